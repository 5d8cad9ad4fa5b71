"""Distance-threshold similarity joins on Spark DataFrames, and what is built on them."""

__version__ = "0.1.0"
