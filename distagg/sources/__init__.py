"""Tables in, tables out, and shared scratch space."""
