"""operators of cutwatch."""
