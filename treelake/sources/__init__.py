"""Reading trees from tables, markup, JSON, paths and edges; writing tags and sorted tables."""
