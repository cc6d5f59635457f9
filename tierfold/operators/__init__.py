"""Operators on recipes, indexes, containers and bills. All take and return lazy DataFrames."""
