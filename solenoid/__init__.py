"""Divergence-free flow solver on Spark DataFrames."""
