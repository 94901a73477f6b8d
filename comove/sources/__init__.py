"""Sources, sinks and the stream collections of the given tables."""
