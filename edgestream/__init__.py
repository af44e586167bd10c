"""Frequent connected edge sets over streams of graphs, on Spark DataFrames."""
