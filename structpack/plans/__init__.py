"""Driver-side planning: catalogs of presence vectors, impurity, tree induction, routing, sort orders and skipping."""
