"""Readers, writers and the deterministic stand-in collections."""
