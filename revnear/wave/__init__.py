"""All sites together: a fixed number of joins, no loop over entries."""
