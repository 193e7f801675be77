"""Driver-side reasoning: conditions, bounds, classes, reductions, participants, cost."""
