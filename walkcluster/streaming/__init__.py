"""streaming of the clustering engine."""
