"""Column functions on attribute masks, and their SQL registration."""
