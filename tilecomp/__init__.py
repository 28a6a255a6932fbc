"""Declarative array comprehensions compiled to Spark DataFrame plans."""
