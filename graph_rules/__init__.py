"""Reasoning about attribute rules on property graphs, on Spark DataFrames."""
