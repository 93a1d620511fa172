"""Reading and writing triples."""
