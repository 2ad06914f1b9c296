"""Locality-first warehouse query engine on PySpark."""
