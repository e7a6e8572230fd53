"""kernels of the clustering engine."""
