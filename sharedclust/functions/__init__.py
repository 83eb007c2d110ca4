"""Driver-side and in-batch numeric functions: metrics, guide tables, block kernels."""
