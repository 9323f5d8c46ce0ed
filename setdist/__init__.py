"""Exact comparison of point sets by the Hausdorff distance, on Spark DataFrames."""
