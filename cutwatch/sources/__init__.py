"""Sources, sinks and scratch storage of cutwatch."""
