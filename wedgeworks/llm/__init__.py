"""Training-data operators: language ID, dedup, tokenising, archives, fingerprints, packing."""
