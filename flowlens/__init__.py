"""Data-flow lifecycle analysis of workflows on Spark."""
