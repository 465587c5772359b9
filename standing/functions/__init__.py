"""Functions beyond the built-in ones."""
