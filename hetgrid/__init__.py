"""Weight-aware partitioning of structured grids, written for Spark DataFrames."""
