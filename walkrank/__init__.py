"""Personalized random-walk scores of every node of a large weighted graph, on Spark DataFrames."""
