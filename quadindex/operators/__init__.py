"""Methods: decomposition, tree, queries, baselines, measures."""
