"""Python functions for small results."""
