"""The given tables as triples, ontologies over them, and experiment workloads."""
