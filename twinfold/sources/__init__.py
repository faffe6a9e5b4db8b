"""Readers with explicit schemas, the stores that signatures are kept in, and the change feed."""
