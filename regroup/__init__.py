"""Similarity regrouping of byte objects, written for Spark DataFrames."""
