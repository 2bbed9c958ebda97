"""streaming of cutwatch."""
