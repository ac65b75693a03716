"""Graphs and patterns."""
