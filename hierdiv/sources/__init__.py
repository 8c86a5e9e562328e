"""Sources and sinks beyond the given tables."""
