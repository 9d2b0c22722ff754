"""Operators on DataFrames of uncertain objects."""
