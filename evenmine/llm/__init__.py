"""Training-data operators: dedup, packing, filters, archives, language models."""
