"""Frontier search (F1-F19): expand, bound, probe, stop; for many queries at once.

Every query concept starts a breadth-first walk along valid paths (up, then down; never up again). A walk comes to a concept
at the level that is the fewest hops through a common ancestor, so the walks' levels are read off the ancestor closure, once
for a search, as one row of numbers for each concept. At each level, documents of the concepts reached so far are touched
through the inverted index, or by the forward index once a good part of all concepts is reached; first touches give exact
partial distances, and untouched concepts are at least a level farther, which bounds a document from below. In order of
bounds, documents whose estimated error is small enough are probed: their distance is computed from the forward index.

Nothing is stored between levels. A document's levels tell its bounds at earlier levels too, so whether it was examined
before follows from the places (a bound and a doc_id) where each query stopped.

The driver holds k results for each query, heads of its candidates, its places in their orders, and, while it shares them with
the tasks, the levels of some walks at all concepts (CELLS at a time, unless one query alone has more).
"""

from __future__ import annotations

import time
from bisect import insort
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Row, Window
from pyspark.sql import functions as F

from ontorank.operators.baselines import best_rows, nearer, ranked
from ontorank.operators.distance import lift_distance
from ontorank.operators.ontology import Ontology, ancestor_closure, ancestor_lists, path_addresses
from ontorank.operators.pairtrie import pair_distance, pair_distance_kernel, pieces
from ontorank.session import remembered, scratch
from ontorank.sources.collections import Collection

KERNELS = {"lift": lift_distance, "pairtrie": pair_distance, "kernel": pair_distance_kernel}
TRACE = "query_id long, level int, frontier long, candidates long, probes int, covered int, probe_hits int, kth double, bound double, seconds_expand double, seconds_index double, seconds_bound double, seconds_distance double"
TOPK = "query_id long, rank int, doc_id long, dist double"
#: Levels (of a walk at a concept) that are shared with tasks at once; numbers that a task works on at once.
CELLS, TASK_CELLS = 64_000_000, 8_000_000
#: Candidates of a query that a level's first job reads, at least (later ones read four times as many), and of them those that may be probed ahead of the query.
READ, AHEAD = 2048, 8192
#: Of all concepts, the share that may be reached before documents are read whole.
NEAR = 0.05


#: Arrow's types of the columns of what the driver tells.
ARROW = {"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "array<long>": pa.list_(pa.int64())}


def told(spark, rows: list[tuple], schema: str) -> DataFrame:
    """A DataFrame of rows that the driver has, as a local relation: reading it back takes no job."""
    fields = [f.split() for f in schema.split(", ")]
    columns = zip(*rows) if rows else [()] * len(fields)
    return spark.createDataFrame(pa.table({name: pa.array(c, ARROW[kind]) for (name, kind), c in zip(fields, columns)}), schema)


@dataclass
class Query:
    n: int
    best: list[tuple[float, int, bool]] = field(default_factory=list)  # distance, document, whether it was probed
    place: tuple[float, int] | None = None  # of the last candidate examined at this level
    probes: int = 0
    covered: int = 0
    done: bool = False
    shown: int = 0
    past: list[tuple[int, float, float, int]] = field(default_factory=list)  # level, k-th distance and place of earlier levels
    ahead: list[tuple] = field(default_factory=list)  # candidates read: lower, document, partial, full
    more: bool = True  # whether others may follow them

    def kth(self, k: int) -> float:
        return self.best[k - 1][0] if len(self.best) >= k else float("inf")


@dataclass
class Walks:
    """The walks of some queries: columns of `levels`, those of a query side by side from its place in `starts` on."""

    queries: list[int]
    starts: list[int]
    ids: np.ndarray  # concepts
    least: np.ndarray  # the level at which the first walk comes to each
    near: dict[int, int]  # concepts by the level at which the first walk comes to them
    states: dict[tuple[int, int], int]  # of the frontier by query and level
    shared: object  # broadcast: sorted concepts and their levels


@dataclass
class Start:
    """What a search begins with, whatever k, err or mode: queries' valid concepts and their walks; `seconds` is what it took.

    Searches of the same queries can share one. The maker closes it.
    """

    known: DataFrame
    sizes: dict[int, int]
    parts: list[Walks]
    seconds: float

    def close(self) -> None:
        for w in self.parts:
            w.shared.destroy()


def start(o: Ontology, queries: DataFrame) -> Start:
    ancestor_lists(o)
    spark = queries.sparkSession
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(4 << 20))
    t = time.perf_counter()
    asks: dict[int, set[int]] = {}
    for r in queries.select("query_id", "concept_id").collect():
        asks.setdefault(r["concept_id"], set()).add(r["query_id"])
    # concepts that the ontology doesn't know have no lifts
    origins = F.broadcast(told(spark, [(c,) for c in asks], "concept_id long"))
    found = ancestor_closure(o).join(origins, "concept_id").select("concept_id", "ancestor_id", "up").collect()
    lifts = [Row(query_id=q, origin=r["concept_id"], ancestor_id=r["ancestor_id"], up=r["up"]) for r in found for q in asks[r["concept_id"]]]
    valid = sorted({(r["query_id"], r["origin"]) for r in lifts})
    known, sizes = told(spark, valid, "query_id long, concept_id long"), Counter(q for q, _ in valid)
    if not sizes:
        return Start(known, {}, [], time.perf_counter() - t)
    size = remembered(spark, (*o.key, "size"), lambda: ancestor_closure(o).agg(F.max("up").alias("height"), F.count_if(F.col("up") == 0).alias("concepts")).collect()[0])
    groups: list[list[int]] = [[]]
    for q in sorted(sizes):
        if groups[-1] and size["concepts"] * sum(sizes[x] for x in (*groups[-1], q)) > CELLS:
            groups.append([])
        groups[-1].append(q)
    return Start(known, dict(sizes), [walked(o, lifts, g, size["height"]) for g in groups], time.perf_counter() - t)


def matrix(column: pa.Array, kind: str, width: int) -> np.ndarray:
    """The rows of a column of byte strings of one length as rows of numbers."""
    if not len(column):
        return np.empty((0, width), kind)
    at = np.frombuffer(column.buffers()[1], np.int32)[column.offset]
    return np.frombuffer(column.buffers()[2], kind, len(column) * width, int(at)).reshape(-1, width)


def walked(o: Ontology, lifts: list, queries: list[int], height: int) -> Walks:
    """The levels at which the queries' walks come to each concept; lifts: query_id, origin, ancestor_id, up of the queries' concepts."""
    spark, kind = o.edges.sparkSession, "u1" if 2 * height < 255 else "u2"
    none, wanted = int(np.iinfo(kind).max), set(queries)
    mine = [r for r in lifts if r["query_id"] in wanted]
    columns = {x: i for i, x in enumerate(sorted({(r["query_id"], r["origin"]) for r in mine}))}
    number = {x: i for i, x in enumerate(sorted({r["ancestor_id"] for r in mine}))}
    wanted_ids = np.array(list(number), np.int64)
    up = np.full((len(number), len(columns)), none, np.int32)
    for r in mine:
        up[number[r["ancestor_id"]], columns[r["query_id"], r["origin"]]] = r["up"]
    queries = sorted(wanted)
    first: dict[int, int] = {}
    for (q, _), i in columns.items():
        first.setdefault(q, i)
    starts, width = [first[q] for q in queries], len(columns)
    ends = [*starts[1:], width]

    def levels(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            held, of = b.column("lifts").flatten(), np.repeat(np.arange(b.num_rows), np.diff(b.column("lifts").offsets.to_numpy()))
            ancestors = held.field("ancestor_id").to_numpy()
            no = np.minimum(np.searchsorted(wanted_ids, ancestors), len(wanted_ids) - 1)
            there = wanted_ids[no] == ancestors
            no, hops, sizes = no[there], held.field("up").to_numpy()[there], np.bincount(of[there], minlength=b.num_rows)
            met = np.flatnonzero(sizes)  # concepts that share an ancestor with the queries'
            concepts, sizes = b.column("concept_id").take(pa.array(met)), sizes[met]
            at = np.concatenate(([0], np.cumsum(sizes)))
            for x, y in pieces(sizes * width, TASK_CELLS):
                part = slice(at[x], at[y])
                own = no[part][hops[part] == 0]
                of_own = np.repeat(np.arange(y - x), sizes[x:y])[hops[part] == 0]
                found = np.minimum.reduceat(up[no[part]] + hops[part][:, None], at[x:y] - at[x], axis=0).astype(kind)
                climbed: list[bytes | None] = [None] * (y - x)
                for i, a in zip(of_own, own):
                    climbed[i] = up[a].astype(kind).tobytes()
                yield pa.RecordBatch.from_arrays([concepts[x:y], pa.array([r.tobytes() for r in found], pa.binary()), pa.array(climbed, pa.binary())], ["concept_id", "levels", "climbed"])

    rows = ancestor_lists(o).mapInArrow(levels, "concept_id long, levels binary, climbed binary").toArrow()
    ids = np.concatenate([c.to_numpy() for c in rows.column("concept_id").chunks])
    values = np.concatenate([matrix(c, kind, width) for c in rows.column("levels").chunks])
    climbing = rows.column("climbed").is_valid().to_numpy().nonzero()[0]
    least, counts = values.min(axis=1), {}
    for q, a, z in zip(queries, starts, ends):
        of_query = sum(np.bincount(values[:, i], minlength=none + 1) for i in range(a, z))
        # a walk that comes up to a concept where it has come down before is another state
        for i in climbing:
            x = np.frombuffer(rows.column("climbed")[int(i)].as_py(), kind)[a:z]
            of_query += np.bincount(x[(x != none) & (values[i, a:z] < x)], minlength=none + 1)
        counts |= {(q, level): int(of_query[level]) for level in np.flatnonzero(of_query)}
    near = {int(level): int(n) for level, n in enumerate(np.bincount(least)) if n}
    del rows
    order = np.argsort(ids)
    ids, values, least = ids[order], values[order], least[order]
    shared = spark.sparkContext.broadcast((ids, values, least))
    pa.default_memory_pool().release_unused()
    return Walks(queries, starts, ids, least, near, counts, shared)


def touched(b: pa.RecordBatch, ids: np.ndarray, values: np.ndarray, least: np.ndarray, level: int | None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Of documents (doc_id, concepts), those with a concept reached by the level: their rows in the batch, the levels of such concepts, and where each begins."""
    held, sizes = b.column("concepts").flatten().to_numpy(), np.diff(b.column("concepts").offsets.to_numpy())
    at = np.concatenate(([0], np.cumsum(sizes)))
    for x, y in pieces(sizes * values.shape[1], TASK_CELLS):
        concepts = held[at[x] : at[y]]
        place = np.minimum(np.searchsorted(ids, concepts), len(ids) - 1)
        there = ids[place] == concepts
        if level is not None:
            there &= least[place] <= level
        n = np.bincount(np.repeat(np.arange(y - x), sizes[x:y])[there], minlength=y - x)
        docs = np.flatnonzero(n)
        if len(docs):
            yield docs + x, values[place[there]], np.concatenate(([0], np.cumsum(n[docs])[:-1]))


def candidates(w: Walks, collection: Collection, mode: str, level: int, state: dict[int, Query], asked: list[int], read: int) -> tuple[dict[int, list[tuple]], dict[int, int]]:
    """For each query asked for the next candidates behind its place (lower, doc_id, partial, full) in order, and how many it has in all.

    Tasks tell no more than `read` of a query each. What was examined at an earlier level is no candidate any more.
    """
    similar, shared, queries = mode == "similarity", w.shared, w.queries
    width_of = {q: state[q].n for q in asked}
    places = {q: state[q].place or (float("-inf"), 0) for q in asked}
    past = {q: list(state[q].past) for q in asked}
    column = {q: (w.starts[i], i) for i, q in enumerate(queries) if q in places}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, values, least = shared.value
        kept_rows: dict[int, list[np.ndarray]] = {q: [np.empty(0), np.empty(0, np.int64), np.empty(0), np.empty(0, bool)] for q in column}
        count = dict.fromkeys(column, 0)
        for b in batches:
            doc_ids, n_d = b.column("doc_id").to_numpy(), b.column("n").to_numpy()
            for rows, levels, begins in touched(b, ids, values, least, level):
                docs, n = doc_ids[rows], n_d[rows]
                near = np.ascontiguousarray(np.minimum.reduceat(levels, begins, axis=0).T)
                back = [np.ascontiguousarray(x) for x in np.minimum.reduceat(levels, w_starts, axis=1).T] if similar else None
                held = np.diff([*begins, len(levels)])
                for q, (a, i) in column.items():
                    n_q, mine = width_of[q], near[a : a + width_of[q]]
                    first = mine.min(axis=0)

                    def bound(x: int) -> np.ndarray:
                        """The bound at a level: what isn't reached by it is a level farther."""
                        s = np.minimum(mine, x + 1).sum(axis=0, dtype=np.int32)
                        if not similar:
                            return s.astype(float)
                        return s / n_q + (np.add.reduceat(np.minimum(back[i], x + 1), begins, dtype=np.int64) + (x + 1) * (n - held)) / n

                    hit = first <= level
                    for x, kth, at, at_doc in past[q]:
                        was = first <= x
                        if was.any():
                            lower = bound(x)
                            hit &= ~(was & ((lower > kth) | (lower < at) | (lower == at) & (docs <= at_doc)))
                    count[q] += int(hit.sum())
                    lower, (at, at_doc) = bound(level), places[q]
                    hit &= (lower > at) | (lower == at) & (docs > at_doc)
                    old = kept_rows[q]
                    if len(old[0]) >= read:
                        hit &= lower <= old[0][-1]
                    if hit.any():
                        rows_of = np.flatnonzero(hit)
                        if len(rows_of) > read:  # the rest can't be among the next
                            rows_of = rows_of[lower[rows_of] <= np.partition(lower[rows_of], read - 1)[read - 1]]
                        m = mine[:, rows_of] <= level
                        s, c = np.where(m, mine[:, rows_of], 0).sum(axis=0, dtype=np.int64), m.sum(axis=0)
                        partial, full = s.astype(float), c == n_q
                        if similar:
                            r = np.where(back[i] <= level, back[i], 0)
                            ds, dc = np.add.reduceat(r, begins, dtype=np.int64)[rows_of], np.add.reduceat(back[i] <= level, begins, dtype=np.int64)[rows_of]
                            partial, full = s / n_q + ds / n[rows_of], full & (dc == n[rows_of])
                        new = [np.concatenate(x) for x in zip(old, (lower[rows_of], docs[rows_of], partial, full))]
                        order = np.lexsort((new[1], new[0]))[:read]
                        kept_rows[q] = [x[order] for x in new]
        for q, (lower, docs, partial, full) in kept_rows.items():
            k = len(lower) + 1
            yield pa.RecordBatch.from_arrays([pa.array([q] * k, pa.int64()), pa.array([None, *docs.tolist()], pa.int64()), pa.array([None, *lower.tolist()], pa.float64()), pa.array([None, *partial.tolist()], pa.float64()), pa.array([None, *full.tolist()], pa.bool_()), pa.array([count[q]] + [None] * (k - 1), pa.int64())], ["query_id", "doc_id", "lower", "partial", "full", "n"])

    w_starts = np.array(w.starts)
    reached = sum(n for x, n in w.near.items() if x <= level)
    if reached <= NEAR * sum(w.near.values()):
        near = collection.postings.sparkSession.createDataFrame(pa.table({"concept_id": w.ids[w.least <= level]}))
        docs = collection.postings.join(F.broadcast(near), "concept_id", "left_semi").groupBy("doc_id").agg(F.collect_list("concept_id").alias("concepts"))
        docs = docs.join(collection.sizes, "doc_id").select("doc_id", "concepts", "n") if similar else docs.withColumn("n", F.lit(0))
    else:
        docs = collection.forward.select("doc_id", "concepts", F.size("concepts").alias("n"))
    found = docs.mapInArrow(run, "query_id long, doc_id long, lower double, partial double, full boolean, n long")
    order = Window.partitionBy("query_id", F.isnull("doc_id")).orderBy("lower", "doc_id")
    heads: dict[int, list[tuple]] = {q: [] for q in asked}
    counts = dict.fromkeys(asked, 0)
    names = ["query_id", "n", "lower", "doc_id", "partial", "full"]
    for b in found.withColumn("r", F.row_number().over(order)).where(F.isnull("doc_id") | (F.col("r") <= read)).select(*names).toArrow().to_batches():
        for q, n, *row in zip(*(c.to_pylist() for c in b.columns)):
            if n is None:
                heads[q].append(tuple(row))
            else:
                counts[q] += n
    for x in heads.values():
        x.sort()
    return heads, counts


def lifted(wanted: list[tuple[int, int]], parts: list[Walks], collection: Collection, mode: str, state: dict[int, Query]) -> dict[tuple[int, int], float]:
    """Exact distances of (query, document) pairs from the forward index: a walk's level at a concept is their distance."""
    out: dict[tuple[int, int], float] = {}
    spark = collection.postings.sparkSession
    for w in parts:
        column = {q: (w.starts[i], state[q].n) for i, q in enumerate(w.queries)}
        of: dict[int, list[int]] = {}
        for q, d in wanted:
            if q in column:
                of.setdefault(d, []).append(q)
        if not of:
            continue
        shared = w.shared

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, values, least = shared.value
            for b in batches:
                found, doc_ids, asked = [], b.column("doc_id").to_pylist(), b.column("asked").to_pylist()
                for rows, levels, begins in touched(b, ids, values, least, None):
                    for row, x, y in zip(rows.tolist(), begins, [*begins[1:], len(levels)]):
                        for q in asked[row]:
                            a, n_q = column[q]
                            mine = levels[x:y, a : a + n_q]
                            s = int(mine.min(axis=0).sum(dtype=np.int64))
                            found.append((q, doc_ids[row], float(s) if mode == "relevance" else s / n_q + int(mine.min(axis=1).sum(dtype=np.int64)) / int(y - x)))
                yield pa.RecordBatch.from_arrays([pa.array(list(x), k) for x, k in zip(zip(*found) if found else ((), (), ()), (pa.int64(), pa.int64(), pa.float64()))], ["query_id", "doc_id", "dist"])

        asks = F.broadcast(told(spark, list(of.items()), "doc_id long, asked array<long>"))
        docs = collection.forward.join(asks, "doc_id").select("doc_id", "concepts", "asked")
        out |= {(r["query_id"], r["doc_id"]): r["dist"] for r in docs.mapInArrow(run, "query_id long, doc_id long, dist double").collect()}
    return out


def nearest_documents(begun: Start, collection: Collection, mode: str, k: int) -> DataFrame:
    """query_id, rank, doc_id, dist: the k nearest of all documents, each read once for all queries; a task tells no more than k of a query."""
    found, sizes = [collection.postings.sparkSession.createDataFrame([], "query_id long, doc_id long, dist double")], begun.sizes
    for w in begun.parts:
        shared, similar = w.shared, mode == "similarity"
        column, w_starts = {q: (i, a, a + sizes[q]) for i, (q, a) in enumerate(zip(w.queries, w.starts))}, np.array(w.starts)

        def run(batches: Iterator[pa.RecordBatch], shared=shared, column=column, w_starts=w_starts) -> Iterator[pa.RecordBatch]:
            ids, values, least = shared.value
            best: dict[int, tuple] = {}
            for b in batches:
                doc_ids = b.column("doc_id").to_numpy()
                for rows, levels, begins in touched(b, ids, values, least, None):
                    docs, n = doc_ids[rows], np.diff([*begins, len(levels)])
                    near = np.minimum.reduceat(levels, begins, axis=0)
                    back = np.add.reduceat(np.minimum.reduceat(levels, w_starts, axis=1), begins, axis=0, dtype=np.int64) if similar else None
                    for q, (i, a, z) in column.items():
                        dist = near[:, a:z].sum(axis=1, dtype=np.int64).astype(float)
                        if similar:
                            dist = dist / (z - a) + back[:, i] / n
                        best[q] = nearer(best.get(q), dist, docs, k)
            yield from best_rows(best)

        found.append(collection.forward.mapInArrow(run, "query_id long, doc_id long, dist double"))
    return ranked(reduce(DataFrame.unionAll, found), k)


def probe(wanted: list[tuple[int, int]], queries: DataFrame, collection: Collection, o: Ontology, mode: str, kernel: str) -> dict[tuple[int, int], float]:
    """Exact distances of (query, document) pairs: at most a batch of them."""
    spark = queries.sparkSession
    pairs = F.broadcast(spark.createDataFrame([(i, q, d) for i, (q, d) in enumerate(wanted)], "pair_id long, query_id long, doc_id long"))
    d = collection.postings.join(pairs, "doc_id").select("pair_id", F.lit("d").alias("side"), "concept_id")
    q = queries.join(pairs, "query_id").select("pair_id", F.lit("q").alias("side"), "concept_id")
    return {wanted[r["pair_id"]]: r["dist"] for r in KERNELS[kernel](d.union(q), o, mode).collect()}


def frontier_search(
    o: Ontology, collection: Collection, queries: DataFrame, k: int = 10, err: float = 0.9, mode: str = "relevance", *, batch: int = 64, head: int | None = None, frontier_cap: int | None = 50_000,
    ties: str = "doc_id", prune: bool = True, reuse_covered: bool = True, kernel: str = "lift", on_result: Callable[[int, int, int, float], None] | None = None, started: Start | None = None,
) -> tuple[DataFrame, DataFrame]:
    """Top k documents of each query (query_id, concept_id), exactly, and a trace of its levels.

    err: probe a document once its estimated error is no larger (0: when all is covered, 1: at first touch). batch: probes of
    one job; 1 probes one by one, as counts of probes assume. head: candidates read at a time, k + 1 at least. frontier_cap:
    a query with more states than this examines all it has touched before it goes on. ties: "doc_id" settles equal distances
    by doc_id, "any" may stop earlier. on_result(query_id, rank, doc_id, dist) is called as soon as a result is certain.
    started: of the same queries, made before; its seconds are told as the first level's.
    """
    if not 0 <= err <= 1 or k < 1 or mode not in ("relevance", "similarity") or ties not in ("doc_id", "any"):
        raise ValueError("err must be in [0, 1], k positive, mode relevance or similarity, ties doc_id or any")
    spark = queries.sparkSession
    # the indexes are made before, and stay
    ancestor_lists(o)
    if kernel != "lift":
        path_addresses(o)
    collection.forward.schema
    if mode == "similarity":
        collection.sizes.schema
    with scratch(spark):
        mine = started or start(o, queries)
        try:
            return _search(spark, o, collection, mine, k, err, mode, batch, max(head or 0, k + 1, batch), frontier_cap, ties, prune, reuse_covered, kernel, on_result)
        finally:
            if not started:
                mine.close()


def _search(spark, o, collection, started, k, err, mode, batch, head, frontier_cap, ties, prune, reuse, kernel, on_result) -> tuple[DataFrame, DataFrame]:
    known, parts = started.known, started.parts
    state = {q: Query(n) for q, n in started.sizes.items()}
    if not state:
        raise ValueError("no query has a concept that the ontology knows")
    states = {x: n for w in parts for x, n in w.states.items()}
    level, trace, seconds_expand, exact = 0, [], started.seconds, {}

    def read(asked: set[int], most: int = 4 * max(head, READ)) -> dict[int, int]:
        counts: dict[int, int] = {}
        for w in parts:
            if mine := [q for q in w.queries if q in asked]:
                heads, n = candidates(w, collection, mode, level, state, mine, most)
                for q, rows in heads.items():
                    state[q].ahead, state[q].more = rows, len(rows) >= most
                counts |= n
        return counts

    def distances(wanted: list[tuple[int, int]]) -> dict[tuple[int, int], float]:
        """Of what is wanted; with it those are computed that would be wanted next."""
        if any(x not in exact for x in wanted):
            asks = set(wanted)
            for q in {q for q, _ in wanted}:
                s, kth = state[q], state[q].kth(k)
                for lower, d, partial, full in s.ahead[:AHEAD]:
                    if lower > kth or waits(q, lower, partial, full):
                        break
                    if not (reuse and full):
                        asks.add((q, d))
            asks = sorted(x for x in asks if x not in exact)
            exact.update(lifted(asks, parts, collection, mode, state) if kernel == "lift" else probe(asks, known, collection, o, mode, kernel))
        return {x: exact[x] for x in wanted}

    def waits(q: int, lower: float, partial: float, full: bool) -> bool:
        return (0.0 if lower == 0 else 1 - partial / lower) > err and q not in forced and not (reuse and full)

    while True:
        t1 = time.perf_counter()
        over = [q for q, s in state.items() if not s.done]
        n_candidates = read(set(over), max(head, READ))
        t2 = time.perf_counter()
        forced = {q for q in over if frontier_cap is not None and states.get((q, level), 0) > frontier_cap}
        first = _examine(state, k, batch, head, reuse, read, waits, distances)
        t3 = time.perf_counter()
        for q in over:
            s = state[q]
            n = states.get((q, level), 0)
            unseen = float(s.n * (level + 1) if mode == "relevance" else 2 * (level + 1)) if n else float("inf")
            outstanding = min(first.get(q, float("inf")), unseen)
            kth = s.kth(k)
            if on_result:
                while s.shown < min(k, len(s.best)) and (s.best[s.shown][0] < outstanding or ties == "any" and s.best[s.shown][0] <= outstanding):
                    on_result(q, s.shown + 1, s.best[s.shown][1], s.best[s.shown][0])
                    s.shown += 1
            s.done = outstanding > kth or ties == "any" and outstanding >= kth or outstanding == float("inf")
            trace.append((q, level, n, n_candidates.get(q, 0), s.probes, s.covered, sum(p for _, _, p in s.best[:k]), None if kth == float("inf") else kth, None if outstanding == float("inf") else outstanding, seconds_expand, t2 - t1, 0.0, t3 - t2))
            # what comes before a query's place has been examined, and what is farther than its k-th result can't come in
            s.past.append((level, kth if prune else float("inf"), *(s.place or (float("-inf"), 0))))
            s.place = None
        seconds_expand = 0.0
        level += 1
        if all(s.done for s in state.values()):
            break
    rows = [(q, i + 1, d, x) for q, s in state.items() for i, (x, d, _) in enumerate(s.best[:k])]
    if on_result:
        for q, s in state.items():
            for i in range(s.shown, min(k, len(s.best))):
                on_result(q, i + 1, s.best[i][1], s.best[i][0])
    return told(spark, rows, TOPK), told(spark, trace, TRACE)


def _examine(state: dict[int, Query], k: int, batch: int, head: int, reuse: bool, read: Callable, waits: Callable, distances: Callable) -> dict[int, float]:
    """Takes candidates in order of lower bounds until the first that must wait; gives each query's first bound left.

    A head of them is looked at at a time, the next ones behind a query's place; more are read when fewer are at hand.
    """
    first: dict[int, float] = {}
    open_queries = {q for q, s in state.items() if not s.done}
    while open_queries:
        if short := {q for q in open_queries if state[q].more and len(state[q].ahead) < head}:
            read(short)
        heads = {q: state[q].ahead[:head] for q in open_queries}
        for q, rows in heads.items():
            if not rows:
                first[q] = float("inf")
                open_queries.discard(q)
        at = dict.fromkeys(open_queries, 0)
        while at:
            wanted: list[tuple[int, int]] = []
            for q in list(at):
                s, mine_now = state[q], 0
                while True:
                    if at[q] >= len(heads[q]):
                        if mine_now == 0:
                            del at[q]  # more may follow: look at the next head
                            if len(heads[q]) < head:
                                first[q] = float("inf")
                                open_queries.discard(q)
                        break
                    lower, doc_id, partial, full = heads[q][at[q]]
                    first[q] = lower
                    if lower > s.kth(k) or waits(q, lower, partial, full):
                        if mine_now == 0:
                            del at[q]
                            open_queries.discard(q)
                        break
                    covered = reuse and full
                    if covered and mine_now or mine_now >= batch:
                        break  # probes before it come first
                    s.place = (lower, doc_id)
                    at[q] += 1
                    del s.ahead[0]
                    if covered:
                        s.covered += 1
                        insort(s.best, (partial, doc_id, False))
                    else:
                        wanted.append((q, doc_id))
                        mine_now += 1
            if wanted:
                for (q, d), x in distances(wanted).items():
                    state[q].probes += 1
                    insort(state[q].best, (x, d, True))
            for q in state:
                del state[q].best[max(k, 1) :]
    return first


def query_documents(collection: Collection, ids: DataFrame) -> DataFrame:
    """Similarity queries from documents of the collection (ids: doc_id)."""
    return collection.postings.join(ids.select("doc_id"), "doc_id", "left_semi").select(F.col("doc_id").alias("query_id"), "concept_id")
