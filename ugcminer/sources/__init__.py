"""Readers, writers and the derived fixtures."""
