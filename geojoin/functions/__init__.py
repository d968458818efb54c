"""Column functions: reproducible draws, statistics."""
