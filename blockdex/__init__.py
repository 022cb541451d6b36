"""Block-organised full-text indexes and their measures on Spark."""
