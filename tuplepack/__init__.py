"""Semantic compression of tables with learned models, on Spark DataFrames."""
