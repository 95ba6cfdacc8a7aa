"""Continuous subgraph-pattern filtering over graph streams, on Spark."""
