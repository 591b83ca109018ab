"""Graphs from tables, generators, and files."""
