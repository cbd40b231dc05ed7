"""Spanning forests of large undirected graphs, on PySpark DataFrames."""
