"""Subgraph enumeration and community knowledge bases on Spark DataFrames."""
