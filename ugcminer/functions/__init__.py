"""Page-local kernels and scalar column functions."""
