"""Seed-and-extend alignment of many short strings to many long ones, on Spark DataFrames."""
