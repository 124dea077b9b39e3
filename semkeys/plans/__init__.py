"""Planning: keys, ontologies, dependency order, budgets and scratch tables."""
