"""operators of the sequenced engine."""
