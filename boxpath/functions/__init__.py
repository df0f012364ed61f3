"""Column functions: interval, rectangle, tile and topological relations; path functions."""
