"""Tables, sketch stores and fixtures."""
