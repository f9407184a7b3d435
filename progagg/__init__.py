"""Progressive aggregation with confidence intervals on Spark."""
