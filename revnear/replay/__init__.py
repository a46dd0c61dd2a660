"""Replay of each method for one site at a time over a page tree, with the costs the methods are compared by."""
