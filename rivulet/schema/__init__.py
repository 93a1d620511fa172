"""Schema triples: splitting, closure, versions."""
