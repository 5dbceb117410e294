"""Aggregate functions with mergeable states, and a table function for SQL users."""
