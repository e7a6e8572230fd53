"""operators of the clustering engine."""
