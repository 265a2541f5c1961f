"""plans of the block-budget engine."""
