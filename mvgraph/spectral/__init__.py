"""Eigenpairs and what follows from them."""
