"""functions of the sequenced engine."""
