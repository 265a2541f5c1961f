"""streaming of the block-budget engine."""
