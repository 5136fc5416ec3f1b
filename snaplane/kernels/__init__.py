"""Serial kernels for Arrow tasks."""
