"""Colouring, containers, reducers and costs."""
