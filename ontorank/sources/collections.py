"""Document collections derived from the given tables: postings(doc_id, concept_id)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ontorank.schemas import POSTINGS, check
from ontorank.session import kept
from ontorank.sources.ontologies import concept_id, tokens
from ontorank.sources.tables import table


@dataclass
class Collection:
    """postings: a document's different concepts. Documents without a concept have no distance and aren't in it.

    forward: doc_id, concepts, each document's concepts as one list: the forward index, which alone is written. Postings and
    sizes are read off it.
    """

    postings: DataFrame
    key: tuple
    forward: DataFrame

    @classmethod
    def of(cls, postings: DataFrame, key: tuple) -> Collection:
        def make() -> DataFrame:
            known = check(postings.where("doc_id is not null and concept_id is not null"), POSTINGS)
            # dealt by document once: neither what is distinct nor the lists need another shuffle
            return known.repartition("doc_id").distinct().groupBy("doc_id").agg(F.collect_list("concept_id").alias("concepts"))

        forward = kept(postings.sparkSession, (*key, "forward"), make)
        return cls(forward.select("doc_id", F.explode("concepts").alias("concept_id")), key, forward)

    @property
    def sizes(self) -> DataFrame:
        """doc_id, n: concepts of each document."""
        return self.forward.select("doc_id", F.size("concepts").alias("n"))

    def save(self, name: str, buckets: int = 8) -> tuple[DataFrame, DataFrame]:
        """Forward and inverted index as bucketed tables, by document and by concept; joins on either key need no shuffle of them."""
        spark = self.postings.sparkSession
        for suffix, key, other in (("forward", "doc_id", "concept_id"), ("inverted", "concept_id", "doc_id")):
            self.postings.select(key, other).write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(f"{name}_{suffix}")
        return spark.table(f"{name}_forward"), spark.table(f"{name}_inverted")


def part_concept(key: str = "l_partkey"):
    return concept_id(F.concat(F.lit("part:"), F.col(key).cast("string")))


def ordered(spark: SparkSession, sf_dir: str) -> Collection:
    """ORD, the sparse collection: an order and its parts."""
    li = table(spark, sf_dir, "lineitem")
    return Collection.of(li.select(F.col("l_orderkey").alias("doc_id"), part_concept().alias("concept_id")), (sf_dir, "ord"))


def customers(spark: SparkSession, sf_dir: str) -> Collection:
    """CUST, the dense collection: all orders of a customer as one document."""
    li, o = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    return Collection.of(li.join(o, li["l_orderkey"] == o["o_orderkey"]).select(F.col("o_custkey").alias("doc_id"), part_concept().alias("concept_id")), (sf_dir, "cust"))


def mixed(spark: SparkSession, sf_dir: str, by: str = "ord") -> Collection:
    """MIX: mentions of fewer than ten are of the part's type and size, others of the part."""
    li, p, o = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "part"), table(spark, sf_dir, "orders")
    named = F.when(F.col("l_quantity") < 10, F.concat(F.lit("ts:"), "p_type", F.lit("|"), F.col("p_size").cast("string"))).otherwise(F.concat(F.lit("part:"), F.col("l_partkey").cast("string")))
    rows = li.join(p, li["l_partkey"] == p["p_partkey"])
    if by == "cust":
        rows = rows.join(o, rows["l_orderkey"] == o["o_orderkey"])
    return Collection.of(rows.select(F.col("o_custkey" if by == "cust" else "l_orderkey").alias("doc_id"), concept_id(named).alias("concept_id")), (sf_dir, f"mix-{by}"))


def notes(spark: SparkSession, sf_dir: str, by_source: bool = False) -> Collection:
    """NOTE: documents and their words; SRC: all documents of a source as one."""
    t = tokens(table(spark, sf_dir, "documents"), "text", "doc_id", "source")
    own = F.when(F.col("source").rlike(r"^src\d+$"), F.substring("source", 4, 9).cast("long")) if by_source else F.col("doc_id")
    return Collection.of(t.select(own.alias("doc_id"), concept_id(F.concat(F.lit("w:"), "token")).alias("concept_id")), (sf_dir, "src" if by_source else "note"))


def turns(spark: SparkSession, sf_dir: str, merged: bool = True) -> Collection:
    """CONV: conversations (merged turns), or TURN: single turns, numbered conv_id * 1000 + turn. Words outside the ontology go."""
    c = table(spark, sf_dir, "conversations")
    own = F.col("conv_id") if merged else F.col("conv_id") * 1000 + F.col("turn")
    known = tokens(table(spark, sf_dir, "documents"), "text").select("token").distinct()
    t = tokens(c.select(own.alias("doc_id"), "text"), "text", "doc_id").join(known, "token", "left_semi")
    return Collection.of(t.select("doc_id", concept_id(F.concat(F.lit("w:"), "token")).alias("concept_id")), (sf_dir, "conv" if merged else "turn"))


def pages(spark: SparkSession, sf_dir: str) -> Collection:
    """PAGE: pages without tags, words known to the ontology."""
    p = table(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.regexp_replace("html", r"<[^>]*>", " ").alias("text"))
    known = tokens(table(spark, sf_dir, "documents"), "text").select("token").distinct()
    return Collection.of(tokens(p, "text", "doc_id").join(known, "token", "left_semi").select("doc_id", concept_id(F.concat(F.lit("w:"), "token")).alias("concept_id")), (sf_dir, "page"))


def users(spark: SparkSession, sf_dir: str) -> Collection:
    """USER: what a user did."""
    e = table(spark, sf_dir, "events").select("user_id", "event_type", F.get_json_object("props", "$.k").cast("int").alias("k")).where("k is not null")
    return Collection.of(e.select(F.col("user_id").alias("doc_id"), concept_id(F.concat(F.lit("act:"), "event_type", F.lit("|"), F.col("k").cast("string"))).alias("concept_id")), (sf_dir, "user"))
