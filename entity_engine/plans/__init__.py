"""Plans shared by Spark and the oracle, as SQL text."""
