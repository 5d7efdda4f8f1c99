"""Queries of the experiments and their SQL."""
