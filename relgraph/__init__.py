"""Recursive relational graph queries as Spark DataFrames."""
