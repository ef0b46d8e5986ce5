"""pairbits: agree-set evidence of changing relations, maintained and queried with Spark."""
