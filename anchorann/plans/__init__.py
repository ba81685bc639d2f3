"""Registered queries: the methods and operators on the given tables, with SQL twins for DuckDB."""
