"""Skew-aware term indexing on Spark: rare terms keep postings, frequent terms keep bits."""
