"""Training-data operators: mixing, deduplication, scans, language ID, tokenization."""
