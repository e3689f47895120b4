"""Tree-pattern matching over DataFrames of labelled nodes."""
