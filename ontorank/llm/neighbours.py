"""Approximate nearest neighbours (operator 9): balanced posting lists.

Centroids are fitted on a bounded sample of vectors by k-means that splits clusters grown too large. They are searched by a
small graph in memory: each centroid knows its nearest others, and a best-first walk finds the centroids near a vector.
Every vector goes to the lists of its nearest centroid (its home) and of others not much farther (boundary vectors are
replicated). A query searches the nearest lists that are home to k others at least, and those whose centroid is within a
ratio of the last of them, so short lists around it can't leave it with fewer answers than there are. Large lists are cut into slices of
bounded size, and a list's queries into blocks, so a task holds one block against one slice. A posting is copied once for each
block of its list: a copy of one vector meets tens of thousands of queries, so what is shuffled stays far below what is computed.

Equal vectors are one class, stored once with its smallest identifiers: as many as an answer can show and the query itself.
A class that a third of all rows share is thus one posting. Its members' answers differ only by leaving out themselves.

Defined cases: vectors that are null, zero, or hold null or non-finite components take no part, nor do those of another
length than the most common one; rows that repeat an identifier with equal vectors count once, with different vectors each
vector stands for itself; with fewer than k candidates all found are returned; ties go to the smaller identifier.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from heapq import heappop, heappush

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ontorank.llm.common import map_arrow, materialize, table

#: Vectors that centroids are fitted on: so many (those of smallest hash), and so many for each centroid.
FIT_VECTORS, FIT_EACH = 20_000, 10
#: Vectors a list should hold; from so many lists on their number and their size grow alike, by the square root of all vectors.
LIST_SIZE, EVEN_LISTS = 400, 2048
#: A vector is put on up to so many lists, those within this ratio of its nearest centroid's distance.
REPLICAS, NEAR = 4, 1.15
#: A query searches up to so many lists, or so many times the square root of their number, those within this ratio, and more
#: only where these hold too few vectors.
PROBES, PROBES_ROOT, RATIO = 48, 3, 1.6
#: Bytes of vectors on either side of a task: lists are cut into slices and their queries into blocks of so many.
TILE_BYTES = 16 << 20


@dataclass
class Lists:
    centroids: np.ndarray
    edges: np.ndarray  # the nearest other centroids of each

    def walk(self, x: np.ndarray, most: int, width: int) -> tuple[np.ndarray, np.ndarray]:
        """Best-first walk over the graph from a few entry points: centroids near x and their squared distances, nearest first."""
        start = range(0, len(self.centroids), max(1, len(self.centroids) // 16))
        seen, heap, found = set(), [], []
        for c in start:
            seen.add(c)
        d = ((self.centroids[list(seen)] - x) ** 2).sum(1)
        for c, v in zip(list(seen), d):
            heappush(heap, (float(v), c))
        while heap:
            v, c = heappop(heap)
            if len(found) >= width and v > found[min(width, len(found)) - 1][0]:
                break
            found.append((v, c))
            found.sort()
            fresh = [e for e in self.edges[c] if e not in seen]
            if fresh:
                seen.update(fresh)
                for e, v in zip(fresh, ((self.centroids[fresh] - x) ** 2).sum(1)):
                    heappush(heap, (float(v), int(e)))
        best = found[:most]
        return np.array([c for _, c in best], int), np.array([v for v, _ in best])


def list_count(n: int) -> int:
    """Lists for n vectors."""
    even = EVEN_LISTS * LIST_SIZE
    return max(1, n // LIST_SIZE if n <= even else int(EVEN_LISTS * (n / even) ** 0.5))


def probe_count(lists: int) -> int:
    """Lists that a query searches at most. The share it needs falls more slowly than 1 / lists, so a fixed number loses recall."""
    return max(PROBES, int(np.ceil(PROBES_ROOT * lists**0.5)))


def balanced_centroids(x: np.ndarray, k: int, rounds: int = 8) -> np.ndarray:
    """k-means of x; after each round the largest clusters are split in place of the smallest."""
    rng = np.random.default_rng(0)
    k = max(1, min(k, len(x)))
    c = x[rng.choice(len(x), k, replace=False)].copy()
    for step in range(rounds):
        near = nearest(x, c)
        size = np.bincount(near, minlength=k)
        held = np.flatnonzero(size)
        ends = np.cumsum(size)[held]
        c[held] = np.add.reduceat(x[np.argsort(near, kind="stable")], ends - size[held]) / size[held, None]
        if step < rounds - 1:
            mean = len(x) / k
            large, small = [j for j in np.argsort(-size) if size[j] > 2 * mean], [j for j in np.argsort(size) if size[j] < mean / 4]
            for a, b in zip(large, small):
                members = x[near == a]
                c[b] = members[rng.integers(len(members))]
    return c


def nearest(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    half = (c * c).sum(1) / 2
    step = max(1, (8 << 20) // len(c))
    return np.concatenate([np.argmin(half - x[i : i + step] @ c.T, axis=1) for i in range(0, len(x), step)]) if len(x) else np.zeros(0, int)


def fit(x: np.ndarray, n: int, degree: int = 24) -> Lists:
    """Lists for n vectors, from the sample x."""
    c = balanced_centroids(x, list_count(n))
    near, step = [], max(1, (8 << 20) // len(c))
    for i in range(0, len(c), step):
        d = (c * c).sum(1) - 2 * c[i : i + step] @ c.T
        d[np.arange(len(d)), np.arange(i, i + len(d))] = np.inf
        near.append(np.argsort(d, axis=1, kind="stable")[:, : min(degree, len(c) - 1)])
    near = np.concatenate(near)
    edges = [set(map(int, r)) for r in near]
    for a, r in enumerate(near):  # both ways, so that no centroid is out of reach of its neighbours
        for b in r[: degree // 2]:
            edges[int(b)].add(a)
    width = max((len(e) for e in edges), default=0)
    grid = np.array([[*sorted(e), *[a] * (width - len(e))] for a, e in enumerate(edges)], int).reshape(len(c), width)
    return Lists(c, grid)


def choose(lists: Lists, x: np.ndarray, most: int, ratio: float, homes: np.ndarray, need: int) -> tuple[np.ndarray, np.ndarray]:
    """Row and list for each vector of x and each of the lists it searches: home to `need` classes together, if there are so many."""
    rows, cols = [], []
    for i, v in enumerate(x):
        c, d = lists.walk(v, most, most + 8)
        held = np.cumsum(homes[c])
        if held[-1] < need:  # short lists all around, or the walk went no further: all centroids in their order
            d = ((lists.centroids - v) ** 2).sum(1)
            c = np.argsort(d, kind="stable")
            d, held = d[c], np.cumsum(homes[c])
            full = min(int(np.searchsorted(held, need)), len(c) - 1) + 1
            c, d, held = c[: max(most, full)], d[: max(most, full)], held[: max(most, full)]
        last = min(int(np.searchsorted(held, need)), len(c) - 1)
        keep = d <= ratio * ratio * d[last] + 1e-12
        rows += [i] * int(keep.sum())
        cols += c[keep].tolist()
    return np.array(rows, int), np.array(cols, int)


def boundaries(lists: Lists, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row and list for each vector to be indexed and each of the lists it goes to, and whether that is its nearest."""
    rows, cols, home = [np.zeros(0, int)], [np.zeros(0, int)], [np.zeros(0, bool)]
    c = lists.centroids
    most = min(REPLICAS, len(c))
    step = max(1, (8 << 20) // len(c))
    for i in range(0, len(x), step):
        part = x[i : i + step]
        d = np.maximum((part * part).sum(1)[:, None] - 2 * part @ c.T + (c * c).sum(1), 0)
        best = np.argpartition(d, most - 1, axis=1)[:, :most]
        own = np.take_along_axis(d, best, 1)
        r, j = np.nonzero(own <= NEAR * NEAR * own.min(1, keepdims=True) + 1e-12)
        rows.append(r + i)
        cols.append(best[r, j])
        home.append(j == own.argmin(1)[r])
    return np.concatenate(rows), np.concatenate(cols), np.concatenate(home)


def classes_of(vectors: DataFrame, keep: int) -> DataFrame:
    """The different usable vectors: class_id (their smallest id), vector, and ids (the smallest `keep`)."""
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("vector")).where(F.col("vec_id").isNotNull() & F.col("vector").isNotNull())
    sound = ~F.exists("vector", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists("vector", lambda x: x != 0)
    v = v.where(sound).select("vec_id", F.transform("vector", lambda x: x + F.lit(0.0)).alias("vector"))
    length = v.groupBy(F.size("vector").alias("n")).count().orderBy(F.desc("count"), "n").limit(1).collect()
    v = v.where(F.size("vector") == (length[0]["n"] if length else 0)).distinct()
    # the limit of each class is applied before the shuffle, too
    ranked = v.withColumn("r", F.row_number().over(Window.partitionBy("vector").orderBy("vec_id"))).where(F.col("r") <= keep)
    return ranked.groupBy("vector").agg(F.array_sort(F.collect_list("vec_id")).alias("ids")).select(F.element_at("ids", 1).alias("class_id"), "vector", "ids")


def nearest_in_tile(p: pa.Table, q: pa.Table, most: int) -> pa.Table:
    """q, c, d: the `most` nearest classes of p for each of q, ties to the smaller. A matrix product names candidates, whose distances are then taken exactly."""
    empty = pa.table({"q": pa.array([], pa.int64()), "c": pa.array([], pa.int64()), "d": pa.array([], pa.float64())})
    if not p.num_rows or not q.num_rows:
        return empty

    def matrix(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
        return t.column("class_id").to_numpy(), t.column("vector").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(t.num_rows, -1)

    (ids, a), (asked, b) = matrix(p.sort_by("class_id")), matrix(q)
    norm, most, found = (a * a).sum(1), min(most, len(a)), [empty]
    step = max(1, (4 << 20) // len(a))
    for i in range(0, len(b), step):
        part = b[i : i + step]
        own = (part * part).sum(1)
        rough = norm - 2 * part @ a.T
        rough += own[:, None]
        last = np.partition(rough, most - 1, axis=1)[:, most - 1]
        # rounding of the product is far below this slack, so no nearer vector stays out
        r, c = np.nonzero(~(rough > (last + 1e-9 * (own + norm.max()))[:, None]))
        d = np.sqrt(((a[c] - part[r]) ** 2).sum(1))
        order = np.lexsort((c, d, r))
        r, c, d = r[order], c[order], d[order]
        at = np.arange(len(r)) - np.searchsorted(r, r)
        keep = at < most
        found.append(pa.table({"q": asked[i + r[keep]], "c": ids[c[keep]], "d": d[keep]}))
    return pa.concat_tables(found)


def search(vectors: DataFrame, query_ids: DataFrame, k: int = 10) -> DataFrame:
    """query_id, rank, vec_id, score: for each query (query_ids: vec_id) its k nearest of all other vectors (vec_id, embedding)."""
    spark = vectors.sparkSession
    classes = materialize(classes_of(vectors, k + 1), "vector-classes")
    n = classes.count()
    out = "query_id long, rank int, vec_id long, score double"
    if not n:
        return spark.createDataFrame([], out)
    sample = classes.select("class_id", "vector").orderBy(F.xxhash64("class_id"), "class_id").limit(max(FIT_VECTORS, FIT_EACH * list_count(n)))
    x = np.array(sample.toPandas()["vector"].to_list(), float)
    lists = fit(x, n)
    # arrays alone are sent: executors need no class of this package to read them
    sent = spark.sparkContext.broadcast((lists.centroids, lists.edges))

    def assign(queries: bool):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            lists = Lists(*sent.value)
            for b in batches:
                x = b.column("vector").flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1) if b.num_rows else np.zeros((0, 1))
                rows, cols, *home = choose(lists, x, probe_count(len(homes)), RATIO, homes, k + 1) if queries else boundaries(lists, x)
                at = pa.array(rows)
                yield pa.RecordBatch.from_arrays([*(c.take(at) for c in b.columns), pa.array(cols.astype(np.int32)), *map(pa.array, home)], [*b.schema.names, "list", *["home"] * len(home)])

        return run

    postings = materialize(map_arrow(classes, assign(False), "class_id long, vector array<double>, ids array<long>, list int, home boolean"), "vector-lists")
    # a row for each list
    sizes = postings.groupBy("list").agg(F.count(F.lit(1)).alias("count"), F.count_if("home").alias("homes")).collect()
    homes = np.zeros(len(lists.centroids), int)
    for r in sizes:
        homes[r["list"]] = r["homes"]
    usable = vectors.select(F.col("vec_id").cast("long").alias("query_id")).join(query_ids.select(F.col("vec_id").cast("long").alias("query_id")).distinct(), "query_id", "left_semi").distinct()
    members = vectors.select(F.col("vec_id").cast("long").alias("query_id"), F.transform(F.col("embedding").cast("array<double>"), lambda x: x + F.lit(0.0)).alias("vector")).join(usable, "query_id")
    asked = members.join(classes.select("vector", "class_id"), "vector").select("query_id", "class_id").distinct()
    # each different query vector is searched once
    queries = map_arrow(classes.join(asked.select("class_id").distinct(), "class_id", "left_semi").select("class_id", "vector"), assign(True), "class_id long, vector array<double>, list int")
    queries = materialize(queries, "vector-queries")
    rows = max(1, TILE_BYTES // (8 * x.shape[1]))
    slices = {r["list"]: -(-r["count"] // rows) for r in sizes}
    blocks = {r["list"]: -(-r["count"] // rows) for r in queries.groupBy("list").count().collect()}
    shape = spark.createDataFrame([(c, slices.get(c, 0), blocks.get(c, 0)) for c in sorted(slices.keys() & blocks.keys())], "list int, n_slices int, n_blocks int")
    cut = F.broadcast(shape)  # a row for each list
    spread = lambda own, n: F.pmod(F.xxhash64(own), F.col(n)).cast("int")
    left = postings.join(cut, "list").select("list", spread("class_id", "n_slices").alias("slice"), F.explode(F.sequence(F.lit(0), F.col("n_blocks") - 1)).alias("block"), "class_id", "vector")
    right = queries.join(cut, "list").select("list", F.explode(F.sequence(F.lit(0), F.col("n_slices") - 1)).alias("slice"), spread("class_id", "n_blocks").alias("block"), "class_id", "vector")
    tile = lambda p, q: nearest_in_tile(p, q, k + 1)
    near = left.groupBy("list", "slice", "block").cogroup(right.groupBy("list", "slice", "block")).applyInArrow(tile, "q long, c long, d double")
    # a class found on several lists is one answer; k classes and the query's own give k others at least
    best = Window.partitionBy("q").orderBy("d", "c")
    top = near.groupBy("q", "c").agg(F.min("d").alias("d")).withColumn("r", F.row_number().over(best)).where(F.col("r") <= k + 1).select("q", "c", "d")
    shown = top.join(classes.select(F.col("class_id").alias("c"), "ids"), "c").select("q", "d", F.explode("ids").alias("vec_id"))
    answer = asked.withColumnRenamed("class_id", "q").join(shown, "q").where(F.col("vec_id") != F.col("query_id")).groupBy("query_id", "vec_id").agg(F.min("d").alias("score"))
    order = Window.partitionBy("query_id").orderBy("score", "vec_id")
    return answer.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op9_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings", "vec_id", "embedding")
    return search(vectors, vectors.where(F.col("vec_id") % 100 == 0).select("vec_id"))
