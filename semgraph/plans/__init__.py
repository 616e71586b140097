"""Plan choices, measures and the query catalogue."""
