"""The workloads: queries over the given tables, each with its DuckDB twin where SQL can express it."""
