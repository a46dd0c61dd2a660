"""Costs that the methods are compared by."""
