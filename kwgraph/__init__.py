"""Keyword search over data graphs, expressed as Spark DataFrame plans."""
