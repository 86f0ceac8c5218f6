"""Sources, layouts and sinks."""
