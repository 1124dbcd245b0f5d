"""Column functions: geometry on the sphere and astronomical conversions."""
