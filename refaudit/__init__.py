"""Referential-integrity-aware star-join analytics on PySpark."""
