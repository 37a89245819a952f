"""Multi-way sliding-window joins with arbitrary predicates, cut along time, on Spark DataFrames."""
