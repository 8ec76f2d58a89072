"""Part of the area-search engine."""
