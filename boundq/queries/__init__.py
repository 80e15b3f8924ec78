"""Queries over the given tables, and DuckDB SQL with the same results."""
