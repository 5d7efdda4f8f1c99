"""Samples that follow a stream."""
