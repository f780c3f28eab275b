"""Registry of queries and their DuckDB equivalents."""
