"""NumPy kernels that run inside one task; they know nothing about Spark."""
