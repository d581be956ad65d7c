"""Graph mining on Spark: one pluggable matrix-vector step, an eigensolver on top of it, and pattern mining."""
