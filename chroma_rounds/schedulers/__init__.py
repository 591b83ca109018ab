"""Schedulers of updates."""
