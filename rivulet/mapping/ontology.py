"""Schema triples over the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..model import local
from ..vocab import DOMAIN, RANGE, SUBCLASS, SUBPROPERTY


def _sub(kind: str, prefix: str, links: str) -> list[tuple[str, str, str]]:
    """Triples of "A B < C; ..." in short names."""
    out = []
    for part in links.split(";"):
        low, high = part.split("<")
        out += [(prefix + x, kind, prefix + high.strip()) for x in low.split()]
    return out


def _ends(pairs: str) -> list[tuple[str, str, str]]:
    """Domain and range triples of "property Domain Range; ..."; the range may be missing."""
    out = []
    for part in pairs.split(";"):
        p, d, *r = part.split()
        out += [(f"p:{p}", DOMAIN, f"c:{d}"), *((f"p:{p}", RANGE, f"c:{x}") for x in r)]
    return out


ONTOLOGY = (
    _sub(
        SUBCLASS,
        "c:",
        "Segment_AUTOMOBILE Segment_BUILDING Segment_FURNITURE Segment_HOUSEHOLD Segment_MACHINERY < Customer; Customer Supplier < Party; Party < Agent; Agent Artifact Activity Place < Entity;"
        "BrandLine_1 BrandLine_2 BrandLine_3 BrandLine_4 BrandLine_5 < Part; PartType_ECONOMY PartType_LARGE PartType_MEDIUM PartType_PROMO PartType_SMALL PartType_STANDARD < Part; Part < Product; Product < Artifact;"
        "OrderStatus_F OrderStatus_O OrderStatus_P < Order; Order < Transaction; Transaction < Activity; Return_A Return_N Return_R < LineItem; LineItem < TransactionLine; TransactionLine < Activity;"
        "Event_click Event_view < Interaction; Event_purchase Event_signup < Conversion; Event_error < SystemEvent; Interaction Conversion SystemEvent < Event; Event < Activity; Nation Region < Place",
    )
    + [(f"c:Brand_{k}", SUBCLASS, f"c:BrandLine_{(k - 1) // 5 + 1}") for k in range(1, 26)]
    + _sub(SUBPROPERTY, "p:", "placedBy suppliedBy performedBy < involvesParty; hasPart < concernsProduct; lineOf < withinTransaction; livesIn basedIn inRegion < locatedIn; involvesParty concernsProduct withinTransaction locatedIn < relatedTo")
    + _ends("placedBy Order Customer; suppliedBy LineItem Supplier; performedBy Event Customer; involvesParty Activity Party; hasPart LineItem Part; concernsProduct Activity Product; lineOf LineItem Order; livesIn Customer Nation; basedIn Supplier Nation; inRegion Nation Region; locatedIn Entity Place; orderCents Order; balanceCents Party; priceCents Product; eventCents Event")
)

TEXT_ONTOLOGY = (
    _sub(SUBCLASS, "c:", "Doc_de Doc_en Doc_es Doc_fr QualityDoc ToxicDoc < Document; Document Page Turn < TextResource; TextResource Vector Conversation < InformationResource; Source Host < Origin")
    + [(f"c:Cluster_{k}", SUBCLASS, "c:Vector") for k in range(10)]
    + _sub(SUBPROPERTY, "p:", "fromSource hostedOn < hasOrigin")
    + _ends("fromSource Document Source; hostedOn Page Host; hasOrigin InformationResource Origin; turnOf Turn Conversation; spokenAs Turn Role")
)


def schema_table(spark: SparkSession, rows: list[tuple[str, str, str]]) -> DataFrame:
    return local(spark, list(rows), "s string, p string, o string")
