"""Threshold-correlation joins over sliding windows, on Spark DataFrames."""
