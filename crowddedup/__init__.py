"""Crowd-assisted duplicate detection on Spark DataFrames."""
