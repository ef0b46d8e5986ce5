"""Operators on relations, evidence and dependencies."""
