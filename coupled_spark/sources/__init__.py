"""Where tensors, side matrices and factors come from and are kept."""
