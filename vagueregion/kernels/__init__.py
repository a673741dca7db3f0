"""NumPy kernels for one region; coordinates are integers of at most 2**28, so predicates are exact."""
