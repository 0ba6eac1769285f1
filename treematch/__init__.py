"""treematch: tree-pattern matching over positional indexes, written for Spark."""
