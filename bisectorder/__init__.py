"""Bipartite-graph reordering and corpus operators on PySpark."""
