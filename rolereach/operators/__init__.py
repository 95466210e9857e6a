"""The maintenance methods."""
