"""Corpus operators: packing, near duplicates, encoding, fingerprints, archives, quality, extraction, filters."""
