"""The page index as tables."""
