"""Relational operators around the dense-subgraph engine, one module per family."""
