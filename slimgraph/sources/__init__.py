"""Readers, writers, builders and generators of graphs."""
