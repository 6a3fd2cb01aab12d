"""NumPy kernels over one series or window; nothing here imports Spark."""
