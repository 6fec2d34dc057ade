"""Differentially private linear learning on Spark DataFrames."""

__version__ = "0.1.0"
