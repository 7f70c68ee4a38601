"""Training-data operators: dedup, filtering, scoring, sharding, packing and mixing of text corpora."""
