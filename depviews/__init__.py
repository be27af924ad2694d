"""View-and-region hypothesis engine over Spark DataFrames."""
