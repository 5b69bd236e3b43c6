"""Plans of percentage queries and of what surrounds them."""
