"""Subgraph queries over directed property graphs, one-time and continuous, as Spark plans."""
