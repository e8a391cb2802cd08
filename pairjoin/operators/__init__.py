"""Joins, assignments, matchings and relational operators."""
