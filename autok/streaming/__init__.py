"""Streams: scoring, box maintenance and windows."""
