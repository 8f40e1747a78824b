"""streaming of the sequenced engine."""
