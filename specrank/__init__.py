"""Keyword search over structured entities by attribute-level language models, on Spark."""
