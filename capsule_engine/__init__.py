"""Distance-only data summarisation for hierarchical clustering on Spark."""
