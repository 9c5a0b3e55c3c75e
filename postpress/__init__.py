"""Entropy-coded postings lists on Spark DataFrames."""
