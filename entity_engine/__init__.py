"""Entity extraction by boosted boundary patterns and word clusters, on Spark."""
