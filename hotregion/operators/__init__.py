"""Relational operators around region queries, each with the SQL that DuckDB runs for the same rows."""
