"""Networks that change while they are read."""
