"""Readers and writers, and the store of built sketches."""
