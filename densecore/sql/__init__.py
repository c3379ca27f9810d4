"""SQL surface: views over an index, scalar SQL functions, and table functions."""
