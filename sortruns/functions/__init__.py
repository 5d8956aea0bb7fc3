"""Column functions: keys, input shapes, gaps, theory, statistics."""
