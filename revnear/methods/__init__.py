"""One entry to all methods."""
