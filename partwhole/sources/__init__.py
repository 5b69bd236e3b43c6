"""Tables in, tables out, and tables in between."""
