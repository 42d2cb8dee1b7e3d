"""Column builders and registered functions."""
