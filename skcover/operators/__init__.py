"""Search operators: index, neighbours, rings, exact and approximate methods, baselines, measures."""
