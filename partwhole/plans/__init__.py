"""From a query or a text to a plan, and back to SQL."""
