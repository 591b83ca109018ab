"""Streams that feed active sets."""
