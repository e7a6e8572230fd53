"""sources of the clustering engine."""
