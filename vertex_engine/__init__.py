"""Vertex-centric superstep engine on Spark DataFrames."""
