"""Training-data operators: near-duplicates, filters, scoring, token output, packing."""
