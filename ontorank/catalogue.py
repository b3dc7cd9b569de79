"""Every query by name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ontorank.operators import baselines, collection as prep, distance, pairtrie, scan
from ontorank.operators.ontology import ancestor_closure, concept_depth, path_addresses
from ontorank.operators.relational import OPS
from ontorank.operators.relational import SQL as OP_SQL
from ontorank.operators.search import frontier_search
from ontorank.oracles import N_PAIRS, PHRASE_ABBREVIATIONS, PHRASE_NEGATORS, PHRASE_SCOPE, PHRASE_TERMS, SQL, TA_DEPTH
from ontorank.plans import measures as M
from ontorank.plans.draws import draw_concepts, draw_documents
from ontorank.plans.workloads import WORKLOADS, queries_for
from ontorank.session import kept
from ontorank.sources import collections as C
from ontorank.sources import ontologies as S
from ontorank.sources.tables import table
from ontorank.streaming.events import SQL as STREAM_SQL
from ontorank.streaming.events import STREAMS

Query = Callable[[SparkSession, str], DataFrame]


def pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Drawn customers, numbered, each with a drawn set of concepts."""

    def make() -> DataFrame:
        from pyspark.sql import Window

        c = C.customers(spark, sf_dir)
        d = draw_documents(c.sizes, N_PAIRS).select("doc_id", (F.row_number().over(Window.orderBy("doc_id")) - 1).cast("long").alias("pair_id"))  # a few rows
        q = draw_concepts(c.postings.select("concept_id").distinct(), N_PAIRS, 5)
        return c.postings.join(F.broadcast(d), "doc_id").select("pair_id", F.lit("d").alias("side"), "concept_id").union(q.select(F.col("query_id"), F.lit("q"), "concept_id"))

    return kept(spark, (sf_dir, "pairs"), make)


def all_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every customer, each with the drawn set of concepts of number doc_id mod N_PAIRS."""

    def make() -> DataFrame:
        c = C.customers(spark, sf_dir)
        q = draw_concepts(c.postings.select("concept_id").distinct(), N_PAIRS, 5)
        d = c.postings.select(F.col("doc_id").cast("long").alias("pair_id"), F.lit("d").alias("side"), "concept_id")
        stated = d.select("pair_id").distinct().withColumn("query_id", F.pmod("pair_id", F.lit(N_PAIRS).cast("long")))
        return d.union(stated.join(F.broadcast(q), "query_id").select("pair_id", F.lit("q"), "concept_id"))

    return kept(spark, (sf_dir, "all-pairs"), make)


def of_pairs(f: Callable[..., DataFrame], *args, of=pairs) -> Query:
    return lambda spark, sf_dir: f(of(spark, sf_dir), S.catalog(spark, sf_dir), *args)


def crossed(spark: SparkSession, sf_dir: str, of=pairs) -> DataFrame:
    p = of(spark, sf_dir)
    return p.where("side = 'q'").select("pair_id", F.col("concept_id").alias("a")).join(p.where("side = 'd'").select("pair_id", F.col("concept_id").alias("b")), "pair_id")


def weighted(spark: SparkSession, sf_dir: str, of=pairs) -> DataFrame:
    p = of(spark, sf_dir)
    w = p.select("concept_id").distinct().withColumn("weight", (1 + F.col("concept_id") % 3).cast("double"))
    return distance.doc_doc_distance(p, S.catalog(spark, sf_dir), w).withColumn("dist", F.round("dist", 9))


def nodes(spark: SparkSession, sf_dir: str, of=pairs) -> DataFrame:
    return pairtrie.pair_trie_nodes(of(spark, sf_dir), path_addresses(S.catalog(spark, sf_dir)))


def search(name: str, mode: str, n: int, k: int = 10, size: int = 5, err: float | None = None, **options) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        c = C.ordered(spark, sf_dir) if name == "ord" else C.customers(spark, sf_dir)
        e = (0.9 if name == "ord" else 0.5) if err is None else err
        return frontier_search(S.catalog(spark, sf_dir), c, queries_for(spark, sf_dir, name, mode, n, size), k, e, mode, **options)[0]

    return run


def ranked(f: Callable[..., object], name: str, mode: str, n: int, *args, k: int = 10) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        c = C.ordered(spark, sf_dir) if name == "ord" else C.customers(spark, sf_dir)
        out = f(S.catalog(spark, sf_dir), c, queries_for(spark, sf_dir, name, mode, n), k, *args)
        return out[0] if isinstance(out, tuple) else out

    return run


def generic_postings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """ORD with a mention of each part's brand beside the part."""
    li = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    both = F.explode(F.array(F.concat(F.lit("brand:"), "p_brand"), F.concat(F.lit("part:"), F.col("l_partkey").cast("string"))))
    return li.select(F.col("l_orderkey").alias("doc_id"), both.alias("name")).select("doc_id", S.concept_id(F.col("name")).alias("concept_id")).distinct()


def polarity(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("doc_id"), C.part_concept().alias("concept_id"), "l_returnflag")
    return prep.positive(li, "l_returnflag = 'R'")


def annotated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of notes as concepts, negated mentions left out, named by their term again."""
    o = S.affix(spark, sf_dir)
    terms = o.concepts.where("kind = 'w'").select(F.split_part("name", F.lit(":"), F.lit(2)).alias("term"), "concept_id")
    found = prep.annotate(table(spark, sf_dir, "documents").select("doc_id", "text"), terms, {}, ("no", "not", "nicht", "pas", "sin", "kein"), 1)
    return found.join(terms, "concept_id").select("doc_id", "term")


def annotated_phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with negating phrases, abbreviations and terms of several words."""
    o = S.affix(spark, sf_dir)
    terms = o.concepts.where("kind = 'w'").select(F.split_part("name", F.lit(":"), F.lit(2)).alias("term"), "concept_id")
    more = spark.createDataFrame([(t, -i) for i, t in enumerate(PHRASE_TERMS, 1)], "term string, concept_id long")
    terms = terms.unionByName(more)
    found = prep.annotate(table(spark, sf_dir, "documents").select("doc_id", "text"), terms, PHRASE_ABBREVIATIONS, PHRASE_NEGATORS, PHRASE_SCOPE)
    return found.join(terms, "concept_id").select("doc_id", "term")


def merged_notes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All notes of a source as one document."""
    subjects = table(spark, sf_dir, "documents").where(F.col("source").rlike(r"^src\d+$")).select("doc_id", F.substring("source", 4, 9).cast("long").alias("subject"))
    return prep.merge_by(C.notes(spark, sf_dir).postings, subjects)


def text_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """query_id, concept_id: the words of two drawn benchmark items that the word ontology knows."""
    items = table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    words = S.tokens(items.join(F.broadcast(draw_documents(items, 2)), "doc_id"), "text", "doc_id")
    q = words.select(F.col("doc_id").alias("query_id"), S.concept_id(F.concat(F.lit("w:"), "token")).alias("concept_id"))
    return q.join(S.affix(spark, sf_dir).concepts.select("concept_id"), "concept_id", "left_semi").select("query_id", "concept_id")


def text_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark items' words as queries for the most similar conversations."""
    return frontier_search(S.affix(spark, sf_dir), C.turns(spark, sf_dir), text_queries(spark, sf_dir), 5, 0.5, "similarity")[0]


def lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.distance_lists(S.catalog(spark, sf_dir), C.ordered(spark, sf_dir), queries_for(spark, sf_dir, "ord", "relevance", 1))


def threshold(which: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = baselines.threshold_search(lists(spark, sf_dir), queries_for(spark, sf_dir, "ord", "relevance", 1), 10)[which]
        return out.select("query_id", "rank", "dist") if which == 0 else out

    return run


def places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How often each distance occurs between suppliers: the concept matrix of a small tree."""
    o = S.place(spark, sf_dir)
    kinds = o.concepts.where("kind = 'supplier'").select("concept_id")
    m = baselines.concept_matrix(o).join(kinds.withColumnRenamed("concept_id", "a"), "a", "left_semi").join(kinds.withColumnRenamed("concept_id", "b"), "b", "left_semi")
    return m.groupBy("dist").agg(F.count(F.lit(1)).alias("pairs"))


QUERIES: dict[str, Query] = {
    "onto_edges": lambda s, d: S.catalog(s, d).edges,
    "onto_addresses": lambda s, d: path_addresses(S.catalog(s, d)).select("concept_id", F.array_join("addr", ".").alias("addr")),
    "onto_depth": lambda s, d: concept_depth(S.catalog(s, d)).withColumnRenamed("depth", "shallow").join(concept_depth(S.catalog(s, d), "max").withColumnRenamed("depth", "deep"), "concept_id"),
    "onto_closure": lambda s, d: ancestor_closure(S.catalog(s, d)),
    "onto_stats": lambda s, d: prep.ontology_stats(S.catalog(s, d), path_addresses(S.catalog(s, d))),
    "collection_stats_ord": lambda s, d: prep.collection_stats(C.ordered(s, d).postings),
    "collection_stats_cust": lambda s, d: prep.collection_stats(C.customers(s, d).postings),
    "collection_stats_note": lambda s, d: prep.collection_stats(C.notes(s, d).postings),
    "filter_depth": lambda s, d: prep.filter_depth(generic_postings(s, d), S.catalog(s, d)),
    "filter_frequency": lambda s, d: prep.filter_frequency(C.ordered(s, d).postings),
    "filter_coverage": lambda s, d: prep.coverage(C.ordered(s, d).postings, prep.filter_frequency(C.ordered(s, d).postings)),
    "merge_notes": merged_notes,
    "polarity_filter": polarity,
    "annotate_notes": annotated,
    "annotate_phrases": annotated_phrases,
    "radix_dag": lambda s, d: pairtrie.radix_dag(C.users(s, d).postings, S.activity(s, d)),
    "concept_distance": lambda s, d: distance.concept_distance(crossed(s, d), S.catalog(s, d)),
    "doc_concept_distance": of_pairs(distance.doc_concept_distance),
    "doc_query_distance": of_pairs(distance.doc_query_distance),
    "doc_query_distance_norm": of_pairs(distance.doc_query_distance, True),
    "doc_doc_distance": of_pairs(distance.doc_doc_distance),
    "doc_doc_weighted": weighted,
    "pairtrie_nodes": lambda s, d: nodes(s, d).select("pair_id", F.array_join("addr", ".").alias("addr"), "concept_id"),
    "pairtrie_edges": lambda s, d: pairtrie.pair_trie_edges(nodes(s, d)),
    "pairtrie_relevance": of_pairs(pairtrie.pair_distance),
    "pairtrie_similarity": of_pairs(pairtrie.pair_distance, "similarity"),
    "pairtrie_kernel": of_pairs(pairtrie.pair_distance_kernel, "similarity"),
    "lift_similarity": of_pairs(distance.lift_distance, "similarity"),
    "pairwise_relevance": of_pairs(baselines.pairwise_distance),
    "pairwise_similarity": of_pairs(baselines.pairwise_distance, "similarity"),
    "concept_distance_all": lambda s, d: distance.concept_distance(crossed(s, d, all_pairs), S.catalog(s, d)),
    "doc_concept_distance_all": of_pairs(distance.doc_concept_distance, of=all_pairs),
    "doc_query_distance_all": of_pairs(distance.doc_query_distance, of=all_pairs),
    "doc_query_distance_norm_all": of_pairs(distance.doc_query_distance, True, of=all_pairs),
    "doc_doc_distance_all": of_pairs(distance.doc_doc_distance, of=all_pairs),
    "doc_doc_weighted_all": lambda s, d: weighted(s, d, all_pairs),
    "pairtrie_nodes_all": lambda s, d: nodes(s, d, all_pairs).select("pair_id", F.array_join("addr", ".").alias("addr"), "concept_id"),
    "pairtrie_edges_all": lambda s, d: pairtrie.pair_trie_edges(nodes(s, d, all_pairs)),
    "pairtrie_relevance_all": of_pairs(pairtrie.pair_distance, of=all_pairs),
    "pairtrie_similarity_all": of_pairs(pairtrie.pair_distance, "similarity", of=all_pairs),
    "pairtrie_kernel_all": of_pairs(pairtrie.pair_distance_kernel, "similarity", of=all_pairs),
    "lift_similarity_all": of_pairs(distance.lift_distance, "similarity", of=all_pairs),
    "pairwise_relevance_all": of_pairs(baselines.pairwise_distance, of=all_pairs),
    "pairwise_similarity_all": of_pairs(baselines.pairwise_distance, "similarity", of=all_pairs),
    "matrix_places": places,
    "exhaustive_relevance": ranked(baselines.exhaustive_search, "ord", "relevance", 2, "relevance"),
    "exhaustive_similarity": ranked(baselines.exhaustive_search, "ord", "similarity", 2, "similarity"),
    "ta_lists": lists,
    "ta_relevance": threshold(0),
    "ta_cost": threshold(1),
    "ta_accesses": lambda s, d: M.access_counts(threshold(1)(s, d)),
    "ta_similarity_cost": lambda s, d: baselines.threshold_similarity_cost(S.catalog(s, d), C.ordered(s, d), queries_for(s, d, "ord", "similarity", 2), TA_DEPTH),
    "exhaustive_relevance_cust": ranked(baselines.exhaustive_search, "cust", "relevance", 2, "relevance"),
    "exhaustive_pairtrie_cust": ranked(baselines.exhaustive_search, "cust", "relevance", 2, "relevance", "pairtrie"),
    "exhaustive_pairtrie": ranked(baselines.exhaustive_search, "cust", "similarity", 1, "similarity", "pairtrie"),
    "exhaustive_cust": ranked(baselines.exhaustive_search, "cust", "similarity", 2, "similarity", k=100),
    "frontier_similarity_k100": search("cust", "similarity", 1, k=100),
    "scan_similarity_k100": ranked(scan.scan_similarity, "cust", "similarity", 2, k=100),
    "frontier_text": text_search,
    "frontier_relevance_ord": search("ord", "relevance", 2),
    "frontier_relevance_cust": search("cust", "relevance", 2),
    "frontier_similarity_ord": search("ord", "similarity", 2),
    "frontier_similarity_cust": search("cust", "similarity", 1),
    "frontier_eps0": search("ord", "relevance", 2, err=0.0),
    "frontier_eps1": search("ord", "relevance", 2, err=1.0),
    "frontier_capped": search("ord", "relevance", 2, frontier_cap=50),
    "frontier_batch": search("ord", "relevance", 8, 5, 3, frontier_cap=None),
    "scan_relevance": ranked(scan.scan_search, "ord", "relevance", 5),
    "scan_similarity": ranked(scan.scan_similarity, "cust", "similarity", 3),
    "refine_similarity": ranked(scan.refine_search, "cust", "similarity", 3),
    "similarity_join": lambda s, d: scan.similarity_join(S.catalog(s, d), C.ordered(s, d), 1.5).withColumn("dist", F.round("dist", 9)),
} | WORKLOADS | STREAMS | OPS
ORACLE_SQL: dict[str, str] = {**SQL, **STREAM_SQL, **OP_SQL}
