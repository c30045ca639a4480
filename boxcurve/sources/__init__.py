"""Tables, files and derived box tables."""
