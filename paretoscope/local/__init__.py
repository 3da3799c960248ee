"""Local skyline algorithms: numpy kernels over Arrow batches."""
