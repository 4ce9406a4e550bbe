"""Query trees, rewriting, the choice of method, and cost bounds."""
