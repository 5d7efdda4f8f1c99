"""Readers, a data source and the sample catalog."""
