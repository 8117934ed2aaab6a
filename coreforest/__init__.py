"""Hierarchies of k-cores on Spark: coreness, core forest, subgraph search, and the tools around them."""
