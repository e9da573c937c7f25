"""packdex: compressed full-text indexing and search on PySpark DataFrames."""

__version__ = "0.1.0"
