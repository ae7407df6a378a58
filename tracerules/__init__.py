"""Interpretable rule mining over operational logs, on Spark DataFrames."""
