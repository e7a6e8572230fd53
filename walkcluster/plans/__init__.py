"""plans of the clustering engine."""
