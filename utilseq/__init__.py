"""utilseq: exact mining of high-utility sequence patterns on Spark DataFrames."""

__version__ = "0.1.0"
