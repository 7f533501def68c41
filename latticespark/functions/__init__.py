"""Array kernels over Arrow batches, random numbers, and functions registered for SQL."""
