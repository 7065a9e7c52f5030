"""Audience data-management engine on Spark DataFrames."""
