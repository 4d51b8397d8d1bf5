"""Distance index, hubs, queries, baselines and measures."""
