"""Training-data operators: language id, mixing, packing, near-duplicates, search, chat format, toxicity."""
