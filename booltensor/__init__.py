"""Boolean factorisation of sparse 0/1 tensors on Spark."""
