"""Term-indexed tables, search and text mining on Spark."""
