"""Flow-based community detection on large graphs, with Spark DataFrames."""
