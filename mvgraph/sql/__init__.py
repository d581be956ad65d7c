"""Graphs and methods for SQL: temporary views of the tables' graphs, and SQL functions over sketches and blocks."""
