"""Index construction, execution strategies, baselines and measures."""
