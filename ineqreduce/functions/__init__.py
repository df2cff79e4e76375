"""SQL entry points and user-defined functions."""
