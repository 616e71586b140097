"""Column functions and table functions of the graph model."""
