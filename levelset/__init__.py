"""levelset: level-synchronous exploration of very large graphs on Spark DataFrames."""
