"""User-defined functions: scalar, vectorised, aggregate and table functions, kept off hot paths."""
