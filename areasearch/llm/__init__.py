"""Operators that prepare text corpora for training: filters, deduplication, mixing, packing, sharding, search."""
