"""Tables, generated networks and stored indexes."""
