"""Cohesive-subgraph (k-truss) analytics on Spark DataFrames."""
