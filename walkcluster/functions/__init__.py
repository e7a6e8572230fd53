"""functions of the clustering engine."""
