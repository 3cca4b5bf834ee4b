"""Tables, tuple files, stored models and the implicit tuple source."""
