"""A small imperative graph language, its lane-wise rewriting, and its lowering to DataFrames."""
