"""Application-driven graph partitioning on Spark DataFrames."""
