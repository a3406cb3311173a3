"""Planning on the driver: predicates, cascades, costs, choice, measures."""
