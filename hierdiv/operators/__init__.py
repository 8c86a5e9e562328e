"""Items, trees, cells, mining, measures and baselines."""
