"""Core decomposition of bipartite graphs on Spark DataFrames."""
