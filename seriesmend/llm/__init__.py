"""Training-data operators: scoring, privacy, packing, search, dedup, quality, toxicity,
mixing, token storage and language id.  Nothing else in the library imports this package."""
