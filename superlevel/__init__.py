"""Superlevel-set topology on Spark DataFrames."""
