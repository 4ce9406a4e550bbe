"""Atoms (columns to grades) and scoring functions (grades to one grade)."""
