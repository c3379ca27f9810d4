"""Graphs as DataFrames: bipartite edges ``u, v``, general edges ``a < b``, adjacency ``side, id, nbr``."""
