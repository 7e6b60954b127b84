"""Mining of frequent closed boxes in three-axis Boolean data, on Spark."""
