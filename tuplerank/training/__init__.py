"""Training of scorers from implicit feedback."""
