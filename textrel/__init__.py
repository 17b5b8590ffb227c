"""Ranked similarity queries over text columns, on Spark DataFrames."""
