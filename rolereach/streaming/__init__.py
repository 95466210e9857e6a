"""Request and update streams."""
