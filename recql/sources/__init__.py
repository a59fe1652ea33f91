"""Readers, writers and derived edge relations."""
