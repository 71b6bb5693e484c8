"""SQL functions and Python kernels."""
