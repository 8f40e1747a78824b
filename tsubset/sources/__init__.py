"""sources of the sequenced engine."""
