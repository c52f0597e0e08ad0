"""Declarative reachability queries over attributed multi-graphs, planned and run as Spark DataFrames."""
