"""Registered queries over the given tables, with DuckDB SQL for those that SQL can express."""
