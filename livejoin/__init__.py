"""Join queries kept answerable while their tables change, on Spark."""
