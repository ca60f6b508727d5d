"""Operators for preparing training data: media, privacy, language, packing, deduplication and filters."""
