"""Sampling methods, baselines, maintenance and estimates on DataFrames."""
