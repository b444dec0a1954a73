"""Lossless floating-point column codecs on Spark DataFrames."""
