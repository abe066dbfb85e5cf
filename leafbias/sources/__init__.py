"""Point sources: recipes over the given tables, planted clusters, and the leaf store."""
