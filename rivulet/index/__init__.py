"""The index over stored triples: layout, manifest, retrieval, compaction."""
