"""fewpass: sorting in a small, known number of passes, written for Spark DataFrames."""

__version__ = "0.1.0"
