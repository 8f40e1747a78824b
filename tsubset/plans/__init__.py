"""plans of the sequenced engine."""
