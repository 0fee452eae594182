"""Graph methods: updates, stores, cost counters, subgraphs, traversal, forest, temporal paths, centrality."""
