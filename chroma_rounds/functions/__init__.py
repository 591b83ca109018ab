"""SQL dialects and user functions."""
