"""Cost and accuracy."""
