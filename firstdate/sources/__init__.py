"""Readers, writers and the derived catalogues."""
