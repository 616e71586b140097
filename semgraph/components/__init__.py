"""Connected components: several methods over one graph, with one result type."""
