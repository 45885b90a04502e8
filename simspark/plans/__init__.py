"""Expression tree, rewrite rules, query graph, cost model and optimizer."""
