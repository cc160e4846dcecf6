"""Schemas, readers, writers and the derived text and bitext views."""
