"""Identification of objects from uncertain feature vectors, on Spark DataFrames."""
