"""flexseg: compressed bitmap indexes with per-vector segment lengths, on PySpark DataFrames."""

__version__ = "0.1.0"
