"""Reports over triples and batches in DataFrame operators."""
