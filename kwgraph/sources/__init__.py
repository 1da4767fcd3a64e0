"""Readers and writers around the graph."""
