"""Column functions: paths, vectors, physics."""
