"""Dense subgraphs of general and bipartite graphs as cores of a containment graph."""
