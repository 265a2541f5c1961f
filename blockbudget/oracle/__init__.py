"""DuckDB twins of the queries."""
