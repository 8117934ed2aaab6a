"""Graph operators: coreness, core forest, subgraph search, baselines and extensions."""
