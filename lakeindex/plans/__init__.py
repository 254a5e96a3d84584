"""Query plans: reading and rebuilding them, choosing indexes, costing and explaining the choice."""
