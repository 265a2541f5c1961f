"""Training-data operators: tokens, language model, near duplicates, quality, packing, extraction."""
