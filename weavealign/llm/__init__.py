"""Training-data operators: filters, dedup, mixing, packing, scoring and search over a text corpus."""
