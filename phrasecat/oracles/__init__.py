"""Queries of the library by name, each with its DuckDB twin where SQL can express it."""
