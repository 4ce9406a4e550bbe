"""Graded sets that are kept up to date from streams."""
