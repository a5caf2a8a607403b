"""Dependency discovery over row-partitioned data silos, built on Spark DataFrames."""
