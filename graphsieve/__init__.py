"""Approximate subgraph matching on one large labelled graph, written for Spark."""
