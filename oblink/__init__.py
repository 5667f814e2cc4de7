"""oblink: record linkage with hidden bin sizes, written for Spark."""
