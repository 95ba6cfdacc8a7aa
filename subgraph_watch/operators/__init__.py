"""Graph, path-tree, signature, filter, join and baseline operators."""
