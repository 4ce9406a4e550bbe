"""Access paths, ranking and the top-k methods."""
