"""Search inside dictionary-compressed text, expressed on Spark DataFrames."""

__version__ = "0.1.0"
