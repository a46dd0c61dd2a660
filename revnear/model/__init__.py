"""Points, query sites and the adapters that make them from the given tables."""
