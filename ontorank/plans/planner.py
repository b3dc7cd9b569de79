"""Choosing between frontier search and one scan by the postings that a radius would touch."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ontorank.operators.distance import distance_field
from ontorank.operators.ontology import Ontology
from ontorank.sources.collections import Collection


def touched_share(o: Ontology, collection: Collection, queries: DataFrame, radius: int) -> float:
    """Share of all postings whose concept lies within the radius of some query concept."""
    near = distance_field(o, queries, radius).select("concept_id").distinct()
    n = collection.postings.groupBy("concept_id").count()
    got = n.join(near, "concept_id", "left").agg(F.sum("count").alias("all")).collect()[0]["all"] or 0
    mine = n.join(near, "concept_id", "left_semi").agg(F.sum("count").alias("mine")).collect()[0]["mine"] or 0
    return mine / got if got else 0.0


def choose(o: Ontology, collection: Collection, queries: DataFrame, radius: int = 2, most: float = 0.1) -> str:
    """"frontier" while few postings are near, else "scan": many rounds over most of the postings cost more than one scan."""
    return "frontier" if touched_share(o, collection, queries, radius) <= most else "scan"
