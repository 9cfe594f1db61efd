"""Query keys: each a Spark query and, where SQL can say it, its DuckDB oracle."""
