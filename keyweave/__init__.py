"""Keyword search over foreign-key-linked tables, evaluated as shared Spark plans."""
