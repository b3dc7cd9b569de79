"""Distances through common ancestors, by the closure.

pairs: pair_id, side ('d' or 'q'), concept_id. All sums stay integers until the last division, so any engine gives the same.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ontorank.operators.ontology import Ontology, ancestor_closure


def concept_distance(pairs: DataFrame, o: Ontology) -> DataFrame:
    """a, b, dist: fewest hops through a common ancestor, which may be an end itself."""
    up = ancestor_closure(o)
    a = pairs.select("a", "b").distinct().join(up.select(F.col("concept_id").alias("a"), F.col("ancestor_id").alias("x"), F.col("up").alias("u")), "a")
    b = up.select(F.col("concept_id").alias("b"), F.col("ancestor_id").alias("x"), F.col("up").alias("v"))
    return a.join(b, ["b", "x"]).groupBy("a", "b").agg(F.min(F.col("u") + F.col("v")).cast("int").alias("dist"))


def nearest(pairs: DataFrame, o: Ontology, of: str) -> DataFrame:
    """pair_id, concept_id, dist: for each concept of side `of` the distance to the other side's nearest concept.

    The other side is lifted to its ancestors and reduced to the least lift of each, then met by the lifts of `of`.
    """
    up = ancestor_closure(o)
    lifted = pairs.join(up, "concept_id").select("pair_id", "side", "concept_id", "ancestor_id", "up")
    low = lifted.where(F.col("side") != of).groupBy("pair_id", "ancestor_id").agg(F.min("up").alias("low"))
    return lifted.where(F.col("side") == of).join(low, ["pair_id", "ancestor_id"]).groupBy("pair_id", "concept_id").agg(F.min(F.col("up") + F.col("low")).cast("int").alias("dist"))


def doc_concept_distance(pairs: DataFrame, o: Ontology) -> DataFrame:
    return nearest(pairs, o, "q")


def total(near: DataFrame) -> DataFrame:
    return near.groupBy("pair_id").agg(F.sum("dist").alias("s"), F.count(F.lit(1)).alias("n"))


def combined(q: DataFrame, d: DataFrame | None, mode: str, normalize: bool = False) -> DataFrame:
    """pair_id, dist from the sums of the query's side and, for similarity, of the document's side."""
    if mode == "relevance":
        return q.select("pair_id", (F.col("s") / F.col("n") if normalize else F.col("s").cast("double")).alias("dist"))
    both = q.join(d.select("pair_id", F.col("s").alias("ds"), F.col("n").alias("dn")), "pair_id")
    return both.select("pair_id", (F.col("s") / F.col("n") + F.col("ds") / F.col("dn")).alias("dist"))


def lift_distance(pairs: DataFrame, o: Ontology, mode: str = "relevance", normalize: bool = False) -> DataFrame:
    """pair_id, dist for each pair: two joins with the closure, no path is listed."""
    pairs = pairs.select("pair_id", "side", "concept_id").distinct()
    return combined(total(nearest(pairs, o, "q")), total(nearest(pairs, o, "d")) if mode == "similarity" else None, mode, normalize)


def doc_query_distance(pairs: DataFrame, o: Ontology, normalize: bool = False) -> DataFrame:
    return lift_distance(pairs, o, "relevance", normalize)


def doc_doc_distance(pairs: DataFrame, o: Ontology, weights: DataFrame | None = None) -> DataFrame:
    """With weights (concept_id, weight), weighted means; a concept without one weighs 1, as all do by default."""
    if weights is None:
        return lift_distance(pairs, o, "similarity")
    pairs = pairs.select("pair_id", "side", "concept_id").distinct()

    def mean(of: str) -> DataFrame:
        w = F.coalesce("weight", F.lit(1.0))
        return nearest(pairs, o, of).join(weights, "concept_id", "left").groupBy("pair_id").agg((F.sum(w * F.col("dist")) / F.sum(w)).alias(of))

    return mean("q").join(mean("d"), "pair_id").select("pair_id", (F.col("q") + F.col("d")).alias("dist"))


def distance_field(o: Ontology, queries: DataFrame, radius: int | None = None) -> DataFrame:
    """query_id, origin, concept_id, dist: every concept's distance to each query concept, within the radius if one is given."""
    up = ancestor_closure(o)
    q = queries.select("query_id", F.col("concept_id").alias("origin")).distinct()
    lifted = q.join(up.withColumnRenamed("concept_id", "origin"), "origin").select("query_id", "origin", "ancestor_id", F.col("up").alias("u"))
    if radius is not None:
        lifted = lifted.where(F.col("u") <= radius)
    met = lifted.join(up, "ancestor_id").groupBy("query_id", "origin", "concept_id").agg(F.min(F.col("u") + F.col("up")).cast("int").alias("dist"))
    return met if radius is None else met.where(F.col("dist") <= radius)
