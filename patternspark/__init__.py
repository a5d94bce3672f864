"""Declarative pattern matching on property graphs held as Spark tables."""
