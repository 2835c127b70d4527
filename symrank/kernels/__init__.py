"""Packed structures: NumPy kernels that run inside Arrow functions, one shard at a time."""
