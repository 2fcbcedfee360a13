"""Stages of the collective dump, each a function from DataFrames to a DataFrame."""
