"""Relaxing over-selective conjunctive queries and ranking what comes back, on Spark DataFrames."""
