"""Exact skylines over totally and partially ordered attributes, for Spark DataFrames; see ``partialsky.api``."""
