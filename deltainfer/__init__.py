"""Incremental inference of graph neural networks on changing graphs, on Spark."""
