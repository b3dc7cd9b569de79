"""Preparing collections (P1-P4): concept extraction, depth and frequency filters, merging, polarity."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ontorank.operators.ontology import Ontology, concept_depth
from ontorank.session import hinted

# Phrases that negate what follows, and abbreviations of contact words, for expansion before lookup.
NEGATORS = ("no", "not", "without", "absence of", "no evidence of", "negative for", "nicht", "kein", "ohne", "pas", "sans", "sin")
ABBREVIATIONS = {"dr": "doctor", "pt": "patient", "hx": "history of", "dx": "diagnosis"}


def annotate(docs: DataFrame, dictionary: DataFrame, abbreviations: dict[str, str] = ABBREVIATIONS, negators: tuple[str, ...] = NEGATORS, scope: int = 3) -> DataFrame:
    """doc_id, concept_id: different concepts that docs (doc_id, text) mention outside the scope of a negation.

    dictionary: term, concept_id; terms may have several words, several terms may name one concept. Abbreviations are
    expanded before lookup. A mention is negated if its first word is one of the `scope` words behind a negating phrase.
    """
    split = F.filter(F.split(F.lower(F.coalesce("text", F.lit(""))), r"[^a-zà-ÿ]+"), lambda x: x != "")
    if abbreviations:
        known = F.create_map(*(y for a, b in abbreviations.items() for y in (F.lit(a), F.array(*map(F.lit, b.split(" "))))))
        split = F.flatten(F.transform(split, lambda x: F.coalesce(F.try_element_at(known, x), F.array(x))))
    worded = docs.select("doc_id", split.alias("w")).where(F.size("w") > 0)
    places = F.sequence(F.lit(1), F.size("w"))

    def ends_phrase(i: Column) -> Column:
        found = F.lit(False)
        for p in negators:
            parts = p.split(" ")
            found = found | ((i >= len(parts)) & (F.slice("w", F.greatest(i - (len(parts) - 1), F.lit(1)), F.lit(len(parts))) == F.array(*map(F.lit, parts))))
        return found

    worded = worded.withColumn("ends", F.transform(places, ends_phrase))
    terms = hinted(dictionary.select("term", "concept_id", F.size(F.split("term", " ")).alias("n")))
    lengths = sorted(r["n"] for r in dictionary.select(F.size(F.split("term", " ")).alias("n")).distinct().collect())  # few
    # no place of the scope before a mention's first word may end a negating phrase
    free = F.filter(places, lambda i: ~F.exists(F.slice("ends", F.greatest(i - scope, F.lit(1)), F.least(i - 1, F.lit(scope))), lambda x: x))
    said = worded.select("doc_id", "w", F.explode(free).alias("at"))
    if not lengths:
        return said.limit(0).select("doc_id", F.lit(None).cast("long").alias("concept_id"))
    runs = F.array(*(F.struct(F.lit(n).alias("n"), F.array_join(F.slice("w", F.col("at"), F.lit(n)), " ").alias("term")) for n in lengths))
    met = said.select("doc_id", F.explode(runs).alias("x")).select("doc_id", "x.n", "x.term").distinct()
    return met.join(terms, ["n", "term"]).select("doc_id", "concept_id").distinct()


def filter_depth(postings: DataFrame, o: Ontology, min_depth: int = 4) -> DataFrame:
    """Without concepts nearer the root than min_depth."""
    return postings.join(concept_depth(o).where(F.col("depth") >= min_depth).select("concept_id"), "concept_id", "left_semi").select("doc_id", "concept_id")


def filter_frequency(postings: DataFrame, z: float = 1.0) -> DataFrame:
    """Without concepts in more documents than the mean and z standard deviations."""
    n = postings.groupBy("concept_id").agg(F.count(F.lit(1)).alias("n"))
    most = n.agg((F.avg("n") + z * F.stddev_pop("n")).alias("most"))  # one row
    keep = n.join(F.broadcast(most)).where(F.col("n") <= F.col("most")).select("concept_id")
    return postings.join(keep, "concept_id", "left_semi").select("doc_id", "concept_id")


def coverage(before: DataFrame, after: DataFrame) -> DataFrame:
    """concepts_before, concepts_after, share."""
    b, a = before.agg(F.countDistinct("concept_id").alias("concepts_before")), after.agg(F.countDistinct("concept_id").alias("concepts_after"))
    return b.join(a).withColumn("share", F.round(F.col("concepts_after") / F.col("concepts_before"), 9))  # one row each


def merge_by(postings: DataFrame, subjects: DataFrame) -> DataFrame:
    """doc_id, concept_id with each document replaced by its subject (subjects: doc_id, subject)."""
    return postings.join(subjects, "doc_id").select(F.col("subject").alias("doc_id"), "concept_id").distinct()


def positive(mentions: DataFrame, negated: str) -> DataFrame:
    """doc_id, concept_id of mentions that aren't negated."""
    return mentions.where(~F.coalesce(F.expr(negated), F.lit(False))).select("doc_id", "concept_id").distinct()


def collection_stats(postings: DataFrame) -> DataFrame:
    """documents, concepts, mean_concepts."""
    return postings.agg(F.countDistinct("doc_id").alias("documents"), F.countDistinct("concept_id").alias("concepts"), F.round(F.count(F.lit(1)) / F.countDistinct("doc_id"), 9).alias("mean_concepts"))


def ontology_stats(o: Ontology, addresses: DataFrame) -> DataFrame:
    """concepts, edges, children per inner concept, addresses per concept, mean length."""
    e = o.edges.agg(F.count(F.lit(1)).alias("edges"), F.round(F.count(F.lit(1)) / F.countDistinct("parent"), 9).alias("children"))
    a = addresses.agg(F.countDistinct("concept_id").alias("concepts"), F.round(F.count(F.lit(1)) / F.countDistinct("concept_id"), 9).alias("addresses"), F.round(F.avg(F.size("addr")), 9).alias("mean_length"))
    return e.join(a).select("concepts", "edges", "children", "addresses", "mean_length")  # one row each
