"""Sets, graphs, indexes, their baselines and upkeep."""
