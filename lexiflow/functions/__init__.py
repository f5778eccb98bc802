"""Column functions: all composed of built-ins, all row-local."""
