"""Relational operators that Spark lacks: signed differences, prefix and range joins, routing selection."""
