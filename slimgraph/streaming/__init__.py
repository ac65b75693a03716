"""Streams of timeline edges."""
