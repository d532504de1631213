"""Tree-pattern matching with AND/OR branches on Spark."""
