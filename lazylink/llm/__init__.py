"""Training-data operators: tokenising, deduplication, filtering, scoring and mixing of large text tables."""
