"""Shape similarity and topological retrieval on Spark DataFrames."""
