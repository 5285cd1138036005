"""Irreducible high-order correlation mining on PySpark."""
