"""Compression, navigation and mining of large directed graphs by their dense blocks, on Spark DataFrames."""
