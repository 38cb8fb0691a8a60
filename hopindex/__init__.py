"""Reachability labels for directed graphs, with DataFrames."""
