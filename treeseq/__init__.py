"""Relational evaluation of ordered, nested iteration over trees on Spark."""
