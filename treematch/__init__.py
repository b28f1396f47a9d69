"""Tree-pattern matching over region-coded nodes, for Spark."""
