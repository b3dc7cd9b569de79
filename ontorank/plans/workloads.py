"""The experiments (W1-W14) on collections of the given tables: rows of (workload, method, setting, metric, value).

Both collections, both modes, all thresholds, sizes and numbers of results are in the default grids; what is smaller than in
the paper is the number of queries that a setting's mean is over (QUERIES; there 100) and of pairs (N_PAIRS; there 5000).
All are arguments. A setting's queries run as one batch, so seconds a query aren't those of a query alone; w8 times single ones. Settings of the
same queries share what depends on these alone (their valid concepts and walks): it is made once, and its seconds count in each.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from contextlib import closing, contextmanager

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ontorank.operators import baselines, collection as prep, distance, pairtrie, scan
from ontorank.operators.ontology import address_lists, ancestor_closure, ancestor_lists, path_addresses
from ontorank.operators.search import Start, frontier_search, query_documents, start
from ontorank.plans import measures as M
from ontorank.plans.draws import draw_concepts, draw_documents
from ontorank.session import cut, kept, remembered, scratch
from ontorank.sources import collections as C
from ontorank.sources import ontologies as S
from ontorank.sources.tables import table

SIZES, KS, ERRORS = (3, 5, 10, 19), (3, 5, 10, 50, 100), (0.0, 0.25, 0.5, 0.75, 0.9, 1.0)
DEFAULT_ERR = {"cust": 0.5, "ord": 0.9}
#: Queries of a setting by mode, and pairs of a size.
QUERIES, N_PAIRS = {"relevance": 10, "similarity": 3}, 200
SCHEMA = "workload string, method string, setting string, metric string, value double"


def collection_of(spark: SparkSession, sf_dir: str, name: str) -> C.Collection:
    return {"ord": C.ordered, "cust": C.customers, "note": C.notes, "conv": C.turns}[name](spark, sf_dir)


def queries_for(spark: SparkSession, sf_dir: str, name: str, mode: str, n: int, size: int = 5) -> DataFrame:
    c = collection_of(spark, sf_dir, name)
    if mode == "similarity":
        return kept(spark, (*c.key, "queries", mode, n), lambda: query_documents(c, draw_documents(c.sizes, n)))
    return kept(spark, (*c.key, "queries", mode, n, size), lambda: draw_concepts(c.postings.select("concept_id").distinct(), n, size))


def prepared(spark: SparkSession, sf_dir: str, name: str, mode: str, n: int, size: int = 5) -> tuple[S.Ontology, C.Collection, DataFrame]:
    """Ontology, collection and queries of a setting; their plans are built once for a session and state of the tables."""
    return remembered(spark, (sf_dir, "prepared", name, mode, n, size), lambda: (S.catalog(spark, sf_dir), collection_of(spark, sf_dir, name), queries_for(spark, sf_dir, name, mode, n, size)))


@contextmanager
def begun(spark: SparkSession, sf_dir: str, name: str, mode: str, n: int, size: int = 5) -> Iterator[Start]:
    """The start of all searches of these queries. Indexes are made before its clock starts."""
    o, c, q = prepared(spark, sf_dir, name, mode, n, size)
    ancestor_lists(o), c.sizes, c.forward
    with scratch(spark):
        found = start(o, q)
        try:
            yield found
        finally:
            found.close()


def rows(spark: SparkSession, found: list[tuple]) -> DataFrame:
    return spark.createDataFrame(found, SCHEMA)


def w1(spark, sf_dir, n_pairs=N_PAIRS, sizes=SIZES, names=("ord", "cust")) -> DataFrame:
    """Distance methods against the size of random query documents: mean time, growth, trie size.

    Growth is fitted to the time of all pairs, from which that of the smallest size's fixed part (starting jobs) isn't taken off.
    """
    o, out, times = S.catalog(spark, sf_dir), [], []
    path_addresses(o), ancestor_closure(o)  # indexes are made before any clock starts
    methods: dict[str, Callable] = {"pairwise": baselines.pairwise_distance, "pairtrie": pairtrie.pair_distance, "kernel": pairtrie.pair_distance_kernel, "lift": distance.lift_distance}
    for name in names:
        c = collection_of(spark, sf_dir, name)
        concepts = c.postings.select("concept_id").distinct()
        chosen = draw_documents(c.sizes, n_pairs).select("doc_id", (F.row_number().over(Window.orderBy("doc_id")) - 1).cast("long").alias("pair_id"))  # n_pairs rows
        docs = F.broadcast(cut(chosen))
        for size in sizes:
            q = draw_concepts(concepts, n_pairs, size).select(F.col("query_id").alias("pair_id"), F.lit("q").alias("side"), "concept_id")
            d = c.postings.join(docs, "doc_id").select("pair_id", F.lit("d").alias("side"), "concept_id")
            pairs = cut(d.union(q))
            for m, f in methods.items():
                t, _ = M.timed(f(pairs, o, "similarity"))
                times.append((f"{name}/{m}", float(size), t))
                out.append(("w1", m, f"{name} n_q={size}", "ms_per_pair", 1000 * t / n_pairs))
            nodes = pairtrie.pair_trie_nodes(pairs, path_addresses(o))
            out.append(("w1", "pairtrie", f"{name} n_q={size}", "mean_addresses", nodes.count() / n_pairs))
    for r in M.growth_slope(spark.createDataFrame(times, "method string, n double, seconds double")).collect():
        out.append(("w1", r["method"], "all n_q", "log_log_slope", r["slope"]))
    return rows(spark, out)


def run_search(spark, sf_dir, name, mode, n, k=10, size=5, err=None, workload="", started=None, **options) -> list[tuple]:
    return searched(spark, sf_dir, name, mode, n, k, size, err, workload, started, **options)[0]


def run_settings(spark, sf_dir, name, mode, n, settings: list[dict], size=5, workload="") -> list[tuple]:
    """Figures of a run of each setting, all of the same queries."""
    with begun(spark, sf_dir, name, mode, n, size) as started:
        return [x for s in settings for x in run_search(spark, sf_dir, name, mode, n, size=size, workload=workload, started=started, **s)]


def searched(spark, sf_dir, name, mode, n, k=10, size=5, err=None, workload="", started=None, **options) -> tuple[list[tuple], DataFrame]:
    """Figures of a run, and its answer. started: of these queries, made before; its seconds count."""
    o, c, q = prepared(spark, sf_dir, name, mode, n, size)
    err = DEFAULT_ERR[name] if err is None else err
    t = time.perf_counter()
    top, trace = frontier_search(o, c, q, k, err, mode, started=started, **options)
    seconds = (time.perf_counter() - t + (started.seconds if started else 0.0)) / n
    seen = M.search_figures(trace)
    setting = f"{name} {mode} k={k} n_q={size} err={err}" + "".join(f" {a}={b}" for a, b in options.items())
    found = {"seconds_per_query": seconds, **{a: b / n if a.startswith("seconds_") else b for a, b in seen.items()}}
    return [(workload, "frontier", setting, a, None if b is None else float(b)) for a, b in found.items()], top


def run_exhaustive(spark, sf_dir, name, mode, n, k=10, size=5, workload="", method="pairtrie") -> tuple[list[tuple], DataFrame]:
    o, c, q = prepared(spark, sf_dir, name, mode, n, size)
    t = time.perf_counter()
    top = cut(baselines.exhaustive_search(o, c, q, k, mode, method))
    return [(workload, f"exhaustive-{method}", f"{name} {mode} k={k} n_q={size}", "seconds_per_query", (time.perf_counter() - t) / n)], top


def w2(spark, sf_dir, n=QUERIES["relevance"], errors=ERRORS, sizes=(3, 10)) -> DataFrame:
    """Error threshold and query size, relevance, dense."""
    return rows(spark, [x for s in sizes for x in run_settings(spark, sf_dir, "cust", "relevance", n, [{"err": e} for e in errors], s, "w2")])


def w3(spark, sf_dir, n=QUERIES["relevance"], errors=ERRORS, sizes=(3, 10)) -> DataFrame:
    """Error threshold and query size, relevance, sparse."""
    return rows(spark, [x for s in sizes for x in run_settings(spark, sf_dir, "ord", "relevance", n, [{"err": e} for e in errors], s, "w3")])


def w4(spark, sf_dir, n=QUERIES["similarity"], errors=ERRORS, names=("ord", "cust")) -> DataFrame:
    """Error threshold, similarity."""
    return rows(spark, [x for c in names for x in run_settings(spark, sf_dir, c, "similarity", n, [{"err": e} for e in errors], workload="w4")])


def w5(spark, sf_dir, n=QUERIES["relevance"], sizes=SIZES, names=("ord", "cust")) -> DataFrame:
    """Query size: frontier search against exhaustive ranking with the pair trie."""
    return rows(spark, [x for c in names for s in sizes for x in (*run_search(spark, sf_dir, c, "relevance", n, size=s, workload="w5"), *run_exhaustive(spark, sf_dir, c, "relevance", n, size=s, workload="w5")[0])])


def w6(spark, sf_dir, n=None, ks=(3, 10, 100), names=("cust", "ord"), modes=("similarity", "relevance")) -> DataFrame:
    """Number of results: frontier search, filter and refine, one scan and exhaustive ranking, which doesn't depend on it; exactness of each.

    Exhaustive ranking runs once for each collection and mode, with the largest k: smaller ones are its first ranks.
    """
    out = []
    for c in names:
        for mode in modes:
            queries = n or QUERIES[mode]
            found, want = run_exhaustive(spark, sf_dir, c, mode, queries, max(ks), workload="w6")
            lift, other = run_exhaustive(spark, sf_dir, c, mode, queries, max(ks), workload="w6", method="lift")
            out += [*found, *lift, ("w6", "exhaustive-lift", f"{c} {mode} k={max(ks)}", "exactness", M.exactness(other, want))]
            base = found[0][4]
            o, docs, q = prepared(spark, sf_dir, c, mode, queries)
            one = {"scan": scan.scan_search} if mode == "relevance" else {"scan": scan.scan_similarity, "refine": lambda *x: scan.refine_search(*x)[0]}
            with begun(spark, sf_dir, c, mode, queries) as started:
                for k in ks:
                    best = want.where(F.col("rank") <= k)
                    figures, got = searched(spark, sf_dir, c, mode, queries, k, workload="w6", started=started)
                    out += [*figures, ("w6", "frontier", figures[0][2], "exactness", M.exactness(got, best)), ("w6", "frontier", figures[0][2], "per_cent_faster", M.speedup(figures[0][4], base)[1])]
                    for m, f in one.items():
                        t = time.perf_counter()
                        got = cut(f(o, docs, q, k, started) if m == "scan" else f(o, docs, q, k))
                        seconds = (time.perf_counter() - t + (started.seconds if m == "scan" else 0.0)) / queries
                        out += [("w6", m, f"{c} {mode} k={k}", "seconds_per_query", seconds), ("w6", m, f"{c} {mode} k={k}", "exactness", M.exactness(got, best)), ("w6", m, f"{c} {mode} k={k}", "per_cent_faster", M.speedup(seconds, base)[1])]
    return rows(spark, out)


def w7(spark, sf_dir, n=None) -> DataFrame:
    """Probe precision at the default thresholds, both modes and collections."""
    return rows(spark, [x for c in ("cust", "ord") for mode in ("similarity", "relevance") for x in run_search(spark, sf_dir, c, mode, n or QUERIES[mode], workload="w7") if x[3] in ("precision", "probes", "covered")])


def single_times(spark, sf_dir, name, mode, runs, k=10) -> DataFrame:
    """method, seconds of each of so many queries alone: frontier search, exhaustive ranking with the pair trie, one scan."""
    o, c, q = prepared(spark, sf_dir, name, mode, runs)
    address_lists(o), ancestor_lists(o), c.forward  # indexes are made before any clock starts
    if mode == "similarity":
        c.sizes.schema

    def scanned(one: DataFrame) -> None:
        with closing(start(o, one)) as started:
            M.timed((scan.scan_search if mode == "relevance" else scan.scan_similarity)(o, c, one, k, started))

    methods: dict[str, Callable] = {
        "frontier": lambda one: frontier_search(o, c, one, k, DEFAULT_ERR[name], mode),
        "exhaustive": lambda one: M.timed(baselines.exhaustive_search(o, c, one, k, mode, "pairtrie")),
        "scan": scanned,
    }
    times, of = [], {}
    for r in q.select("query_id", "concept_id").collect():
        of.setdefault(r["query_id"], []).append(r)
    for query in sorted(of):
        one = spark.createDataFrame(of[query], "query_id long, concept_id long")
        for m, run in methods.items():
            with scratch(spark):  # nothing of a run stays for the next
                t = time.perf_counter()
                run(one)
                times.append((m, time.perf_counter() - t))
    return spark.createDataFrame(times, "method string, seconds double")


def w8(spark, sf_dir, n=20, name="ord", mode="relevance") -> DataFrame:
    """Significance of the differences in time, over n queries that run alone, one after the other."""
    times = cut(single_times(spark, sf_dir, name, mode, n))
    out = [("w8", r["method"], f"{name} {mode} {n} runs", "mean_seconds", r["m"]) for r in times.groupBy("method").agg(F.avg("seconds").alias("m")).collect()]
    for a, b in (("frontier", "exhaustive"), ("scan", "exhaustive")):
        t, p = M.welch_t(times, a, b)
        out += [("w8", f"welch {a} / {b}", f"{name} {mode} {n} runs", "t", t), ("w8", f"welch {a} / {b}", f"{name} {mode} {n} runs", "p", p)]
    return rows(spark, out)


def w9(spark, sf_dir) -> DataFrame:
    """Statistics of collections and ontologies."""
    out = []
    for name, c in (("ord", C.ordered), ("cust", C.customers), ("mix-ord", C.mixed), ("note", C.notes), ("conv", C.turns), ("page", C.pages), ("user", C.users)):
        out += [("w9", name, "collection", k, float(v)) for k, v in prep.collection_stats(c(spark, sf_dir).postings).collect()[0].asDict().items()]
    for name, f in (("catalog", S.catalog), ("place", S.place), ("activity", S.activity), ("affix", S.affix)):
        o = f(spark, sf_dir)
        out += [("w9", name, "ontology", k, float(v)) for k, v in prep.ontology_stats(o, path_addresses(o)).collect()[0].asDict().items()]
    return rows(spark, out)


def w10(spark, sf_dir) -> DataFrame:
    """Share of concepts that the depth and frequency filters keep."""
    out = []
    for name, c, o in (("ord", C.ordered, S.catalog), ("cust", C.customers, S.catalog), ("note", C.notes, S.affix)):
        p = c(spark, sf_dir).postings
        for what, after in (("depth", prep.filter_depth(p, o(spark, sf_dir))), ("frequency", prep.filter_frequency(p))):
            out.append(("w10", name, what, "share", prep.coverage(p, after).collect()[0]["share"]))
    return rows(spark, out)


def w11(spark, sf_dir, n=QUERIES["relevance"], caps=(10, 100, 1000, None)) -> DataFrame:
    """Sensitivity to the frontier cap."""
    return rows(spark, run_settings(spark, sf_dir, "ord", "relevance", n, [{"frontier_cap": cap} for cap in caps], workload="w11"))


def w12(spark, sf_dir, n=QUERIES["relevance"]) -> DataFrame:
    """Optimisations on and off; early output: how many results were certain before the search ended."""
    early: list[tuple] = []
    with begun(spark, sf_dir, "ord", "relevance", n) as started:
        out = [x for opt in ({}, {"prune": False}, {"reuse_covered": False}, {"head": 1000}, {"ties": "any"}) for x in run_search(spark, sf_dir, "ord", "relevance", n, workload="w12", started=started, **opt)]
        t = time.perf_counter() - started.seconds
        frontier_search(*prepared(spark, sf_dir, "ord", "relevance", n), 10, DEFAULT_ERR["ord"], on_result=lambda *x: early.append((time.perf_counter() - t, *x)), started=started)
        seconds = time.perf_counter() - t
    return rows(spark, [*out, ("w12", "frontier", "on_result", "share_of_time_at_first_result", min(x[0] for x in early) / seconds), ("w12", "frontier", "on_result", "results", float(len(early)))])


def w13(spark, sf_dir, n=2) -> DataFrame:
    """A larger ontology: exact one-scan search of notes on the word ontology."""
    o, c = S.affix(spark, sf_dir), C.notes(spark, sf_dir)
    q = cut(draw_concepts(c.postings.select("concept_id").distinct(), n, 5))
    t = time.perf_counter()
    cut(scan.scan_search(o, c, q, 10))
    s = prep.ontology_stats(o, path_addresses(o)).collect()[0]
    return rows(spark, [("w13", "scan", "note relevance", "seconds_per_query", (time.perf_counter() - t) / n), ("w13", "scan", "note relevance", "concepts", float(s["concepts"])), ("w13", "scan", "note relevance", "addresses", s["addresses"])])


def text_queries(spark, sf_dir, n) -> DataFrame:
    """query_id, concept_id: words of n drawn benchmark items that the word ontology knows."""
    o = S.affix(spark, sf_dir)
    dictionary = o.concepts.where("kind = 'w'").select(F.split_part("name", F.lit(":"), F.lit(2)).alias("term"), "concept_id")
    items = table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    return cut(prep.annotate(items.join(F.broadcast(draw_documents(items, n)), "doc_id"), dictionary).select(F.col("doc_id").alias("query_id"), "concept_id"))


def w14(spark, sf_dir, n=2, k=5) -> DataFrame:
    """Text end to end: benchmark items as queries for the most similar conversations, by frontier search and by one scan."""
    o, c = S.affix(spark, sf_dir), C.turns(spark, sf_dir)
    q = text_queries(spark, sf_dir, n)
    t = time.perf_counter()
    want = cut(scan.scan_similarity(o, c, q, k))
    seconds = time.perf_counter() - t
    t = time.perf_counter()
    top, _ = frontier_search(o, c, q, k, 0.5, "similarity")
    out = [("w14", "scan", f"conv k={k}", "seconds_per_query", seconds / n), ("w14", "frontier", f"conv k={k}", "seconds_per_query", (time.perf_counter() - t) / n), ("w14", "frontier", f"conv k={k}", "exactness", M.exactness(top, want))]
    return rows(spark, [*out, *(("w14", "frontier", f"query {r['query_id']} rank {r['rank']}", "dist", r["dist"]) for r in top.collect())])


WORKLOADS = {f"workload_w{i}": f for i, f in enumerate((w1, w2, w3, w4, w5, w6, w7, w8, w9, w10, w11, w12, w13, w14), 1)}
