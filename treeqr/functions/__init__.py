"""Dense kernels, design-matrix terms and functions that SQL can call."""
