"""Column functions and batch kernels on trees."""
