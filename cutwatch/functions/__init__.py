"""functions of cutwatch."""
