"""Queries: operators applied to the tables, each with a SQL oracle where SQL can express it."""
