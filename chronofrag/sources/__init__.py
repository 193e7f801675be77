"""Reading tables, building temporal relations, storing fragments."""
