"""Component tree, pruning and grouping."""
