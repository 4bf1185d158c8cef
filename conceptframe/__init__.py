"""Concept-graph queries and corpus operators on Spark DataFrames."""
