"""Readers, schemas, fixtures and snapshots."""
