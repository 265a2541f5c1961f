"""functions of the block-budget engine."""
