"""Operators: kernels in plain Python where arrays need it, DataFrame compositions elsewhere."""
