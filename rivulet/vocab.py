"""Terms of the RDF and RDFS vocabularies, in short form."""

TYPE = "rdf:type"
PROPERTY = "rdf:Property"
SUBCLASS, SUBPROPERTY, DOMAIN, RANGE = "rdfs:subClassOf", "rdfs:subPropertyOf", "rdfs:domain", "rdfs:range"
LITERAL, RESOURCE, CLASS, DATATYPE = "rdfs:Literal", "rdfs:Resource", "rdfs:Class", "rdfs:Datatype"
CONTAINER_MEMBERSHIP, MEMBER = "rdfs:ContainerMembershipProperty", "rdfs:member"

#: Predicates of schema triples.
SCHEMA_PREDICATES = (SUBPROPERTY, DOMAIN, RANGE, SUBCLASS)


def is_vocabulary(term: str) -> bool:
    return term.startswith(("rdf:", "rdfs:"))
