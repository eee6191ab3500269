"""Operators on DataFrames: the join methods and what stands around joins."""
