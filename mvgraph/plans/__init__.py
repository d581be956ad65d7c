"""Layouts of the matrix, node orders, and the choice of a round's join."""
