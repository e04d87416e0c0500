"""Readers and derived corpora."""
