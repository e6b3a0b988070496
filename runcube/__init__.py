"""Run-length-compressed summary cubes on Spark DataFrames."""

__version__ = "0.1.0"
