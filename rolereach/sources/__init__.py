"""Tables, fixtures and stored state."""
