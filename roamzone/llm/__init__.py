"""Training-data operators: near-duplicate search, quality, tokens, packing, media, chat."""
