"""Graded-set top-k queries on Spark: every condition grades each object in [0, 1], and the k best come back with grades."""
