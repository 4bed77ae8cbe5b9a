"""Least-energy routing from logged trips, on Spark DataFrames."""
