"""Staged-progression analytics on Spark DataFrames."""
