"""Training-data operators: dedup, packing, search, formatting, filtering, extraction, media."""
