"""operators of the block-budget engine."""
