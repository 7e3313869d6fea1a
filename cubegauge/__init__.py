"""Predict the size of hierarchical data cubes before they are built, on Spark DataFrames."""
