"""Joins and queries over uncertain entity resolution, as Spark DataFrame plans."""
