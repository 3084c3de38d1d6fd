"""Graph programs over DataFrames of edges."""
