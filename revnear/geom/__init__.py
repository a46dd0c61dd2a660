"""Exact lattice geometry as Columns, and NumPy kernels for what has no Column form."""
