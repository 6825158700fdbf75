"""flowmine: process-graph mining from execution logs, written for Spark DataFrames."""

__version__ = "0.1.0"
