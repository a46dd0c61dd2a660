"""Registered queries, experiments and their SQL."""
