"""sources of the block-budget engine."""
