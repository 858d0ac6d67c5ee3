"""Approximate distinct counting as Spark plans."""
