"""Queries by name, with DuckDB SQL beside them."""
