"""Questions asked of a whole series of archived graph snapshots, on Spark DataFrames."""
