"""Rules and plans that are decided before Catalyst sees a query."""
