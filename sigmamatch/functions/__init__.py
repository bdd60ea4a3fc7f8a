"""Column expressions and numpy kernels of the model; all in log space."""
