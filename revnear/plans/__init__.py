"""Helpers around logical plans: reading tables, cutting lineage, checking shapes."""
