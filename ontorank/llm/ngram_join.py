"""N-gram Jaccard join (operator 6): a blocked sparse product of the document by n-gram incidence with its transpose.

Rows of the incidence matrix are classes of documents with equal n-gram sets (one representative each), columns are n-grams
by 64-bit hash. All columns have one order: those known to be common last, then by hash. Two rows that are similar enough
share a column among the first n - ceil(t n) + 1 of each, so only these entries are multiplied; each column is a block.
In a block, pairs are discarded by size and place before overlaps are counted: two rows that are similar enough meet in the
first column that they share, and from there on both must hold enough columns. Overlaps are exact: the two rows' common columns.

What is wanted are the linked groups, so a block isn't squared. Each block first pairs its rows with one pivot; linked rows
fall into components; blocks that hold one component are done. A second pivot follows, and what then remains is done in full:
every row outside a block's largest component against all rows of other components in it. No link between different
components can be missed, and rows of one component need no more links to be found.

Which columns are common is counted over all columns of all documents: tasks send sorted arrays of hash prefixes, four
bytes a column, and groups of prefixes are added up apart. It only sets the order: any set of common columns gives the same
links. It also tells which columns very many documents hold: their blocks are dealt over all tasks, and what a block must know
of itself (its pivot, its components) is aggregated and broadcast back. Before overlaps are counted, a pair's bound is checked on small bitmaps of its rows: the bits in which parities of
two rows differ are no more than the columns in which the rows do.

Defined cases: documents without words or text have n_shingles 0 and are their own component; those of fewer words than
`width` have one n-gram, their whole sequence; rows without doc_id get their count and a null component; rows that share
a doc_id are one node, linked by any of their texts (and link what each of these is linked with); extra columns are
ignored; texts are read whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ontorank.llm.common import broadcast_if_small, join_to_groups, map_arrow, materialize, slices, table

WIDTH, PERCENT = 5, 75
#: Ids that are broadcast, at most; more are joined by shuffle.
BROADCAST_IDS = 2_000_000
#: Columns of this many documents are common; of them, so many of the commonest are told to all tasks (8 bytes each).
COMMON, MOST_COMMON = 8, 1_000_000
#: Columns that a group adds up, about; bits of the largest bitmap.
GROUP, MOST_BITS = 1_000_000, 1 << 13
#: A block or class of more rows than this is never one task's; nor one of more than 1 / MOST_HOT of all rows.
HOT, MOST_HOT, SALTS = 1_000, 100_000, 16
#: Bytes of text that a worker cuts at a time, and columns that it holds before it sends them.
SLICE, HELD = 2 << 20, 1_000_000


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def shingles(texts: pa.Array, width: int = WIDTH) -> list[np.ndarray]:
    """For each text the sorted hashes of its different n-grams."""
    lists = pc.split_pattern_regex(pc.ascii_lower(pc.fill_null(texts, "")), pattern=r"[\x20\x09-\x0D]+")
    rows, coded = pc.list_parent_indices(lists).to_numpy(zero_copy_only=False), lists.flatten().dictionary_encode()
    distinct = coded.dictionary.to_numpy(zero_copy_only=False)
    number = coded.indices.to_numpy(zero_copy_only=False)
    keep = (distinct != "")[number] if len(number) else np.zeros(0, bool)
    n = np.bincount(rows[keep], minlength=len(texts)) if len(number) else np.zeros(len(texts), int)
    with np.errstate(over="ignore"):
        hashed = pd.util.hash_array(distinct.astype(object), categorize=False) if len(distinct) else np.zeros(0, np.uint64)
        h = hashed[number[keep]] if len(number) else hashed
        step = np.uint64(0x9E3779B97F4A7C15)
        run = h.copy()
        for k in range(1, min(width, len(h))):
            run[: len(h) - k] = run[: len(h) - k] * step + h[k:]
        run = mixed(run)
        end, out = np.cumsum(n), []
        for e, size in zip(end, n):
            if size >= width:
                out.append(np.unique(run[e - size : e - width + 1]))
            elif size:
                whole = h[e - size]
                for x in h[e - size + 1 : e]:
                    whole = whole * step + x
                out.append(mixed(np.array([whole + np.uint64(size)])))
            else:
                out.append(run[:0])
    return out


def prefix_size(n: int, percent: int) -> int:
    return n + (-n * percent) // 100 + 1 if n else 0


def bitmap(s: np.ndarray) -> bytes:
    """Parities of a row's columns by their low bits; twice as many bits as columns, within limits."""
    bits = min(MOST_BITS, max(256, 1 << (2 * max(1, len(s)) - 1).bit_length()))
    odd = np.bincount((s & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(bool), bitorder="little").tobytes()


def differing(x: bytes, y: bytes) -> int:
    """Columns in which two rows differ, at least: the larger bitmap is folded to the smaller's size first."""
    a, b = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
    if len(a) < len(b):
        a, b = b, a
    while len(a) > len(b):
        a = a[: len(a) // 2] ^ a[len(a) // 2 :]
    return int(np.bitwise_count(a ^ b).sum())


def summaries(docs: DataFrame, width: int) -> DataFrame:
    """doc_id, n_shingles, digest (of the set; null if empty) and bits (its bitmap)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import hashlib

        for big in batches:
            for b in slices(big, "text", SLICE):
                sets = shingles(b.column("text"), width)
                digests = [hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets]
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([len(s) for s in sets], pa.int64()), pa.array(digests, pa.binary()), pa.array([bitmap(s) if len(s) else None for s in sets], pa.binary())], ["doc_id", "n_shingles", "digest", "bits"])

    return map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), run, "doc_id long, n_shingles long, digest binary, bits binary")


def common_columns(docs: DataFrame, total: int, width: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Sorted prefixes of the commonest columns' hashes, which of them are hot, and how many bits they are shifted by. total: columns of all rows."""
    group_bits = max(5, (max(1, total) // GROUP).bit_length())
    shift = 32 - group_bits

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def flush() -> pa.RecordBatch:
            key, n = np.unique(np.concatenate([*held, np.zeros(0, np.uint64)]) >> np.uint64(shift), return_counts=True)
            held.clear()
            group, at = np.unique(key >> np.uint64(32), return_index=True)
            edge = [*at.tolist(), len(key)]
            low, n = (key & np.uint64(0xFFFFFFFF)).astype(np.uint32), n.astype(np.uint32)
            once = [low[i:j][n[i:j] == 1].tobytes() for i, j in zip(edge, edge[1:])]
            more = [low[i:j][n[i:j] > 1].tobytes() for i, j in zip(edge, edge[1:])]
            times = [n[i:j][n[i:j] > 1].tobytes() for i, j in zip(edge, edge[1:])]
            return pa.RecordBatch.from_arrays([pa.array(group.astype(np.int64)), pa.array(once, pa.binary()), pa.array(more, pa.binary()), pa.array(times, pa.binary())], ["g", "once", "more", "times"])

        for big in batches:
            for b in slices(big, "text", SLICE):
                held += shingles(b.column("text"), width)
                if sum(map(len, held)) > HELD:
                    yield flush()
        yield flush()

    def add_up(key: tuple, t: pa.Table) -> pa.Table:
        read = lambda c, kind: np.frombuffer(b"".join(t.column(c).to_pylist()), kind)
        once, more, times = read("once", np.uint32), read("more", np.uint32), read("times", np.uint32)
        low, at = np.unique(np.concatenate([once, more]), return_inverse=True)
        n = np.bincount(at, np.concatenate([np.ones(len(once)), times.astype(float)]), len(low)).astype(np.int64)
        keep = n >= COMMON
        return pa.table({"k": (low[keep].astype(np.int64) | key[0].as_py() << 32), "n": n[keep]})

    found = map_arrow(docs.select("text"), send, "g long, once binary, more binary, times binary").groupBy("g").applyInArrow(add_up, "k long, n long")
    kept = found.orderBy(F.desc("n"), "k").limit(MOST_COMMON).toArrow()
    k, n = (kept.column(c).to_numpy().astype(np.int64) for c in ("k", "n"))
    order = np.argsort(k)
    return k[order].astype(np.uint64), n[order] > max(HOT, total // MOST_HOT), shift


def entries(docs: DataFrame, common: np.ndarray, hot: np.ndarray, shift: int, width: int, percent: int) -> DataFrame:
    """h, id, n, k, r, hot: the entries of each document's row that must be multiplied; k: its common columns; r: its columns from h on, by the one order; hot: whether h is."""
    sent = docs.sparkSession.sparkContext.broadcast((common, hot))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common, hot = sent.value
        for big in batches:
            for b in slices(big, "text", SLICE):
                sets = shingles(b.column("text"), width)
                size = np.array([len(s) for s in sets], int)
                flat = np.concatenate(sets) if len(sets) else np.zeros(0, np.uint64)
                short = flat >> np.uint64(shift)
                at = np.searchsorted(common, short)
                known = common[np.minimum(at, len(common) - 1)] == short if len(common) else np.zeros(len(flat), bool)
                out, rest, end = [], [np.zeros(0, np.int32)], np.cumsum(size)
                n_common = np.array([known[e - n : e].sum() for e, n in zip(end, size)], int)
                for s, e, n, k in zip(sets, end, size, n_common):
                    late, p = known[e - n : e], prefix_size(int(n), percent)
                    out.append(np.concatenate([s[~late], s[late]])[:p] if k else s[:p])
                    rest.append(np.arange(n, n - p, -1, dtype=np.int32))
                of = np.repeat(np.arange(len(sets)), [len(o) for o in out])
                h = np.concatenate(out) if out else flat
                place = np.minimum(np.searchsorted(common, h >> np.uint64(shift)), max(0, len(common) - 1))
                is_hot = hot[place] & (common[place] == h >> np.uint64(shift)) if len(common) else np.zeros(len(h), bool)
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), b.column("id").take(pa.array(of)), pa.array(size[of].astype(np.int32)), pa.array(n_common[of].astype(np.int32)), pa.array(np.concatenate(rest)), pa.array(is_hot)], ["h", "id", "n", "k", "r", "hot"])

    return map_arrow(docs.select("id", "text"), run, "h long, id long, n int, k int, r int, hot boolean")


def sets_of(docs: DataFrame, width: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for big in batches:
            for b in slices(big, "text", SLICE):
                yield pa.RecordBatch.from_arrays([b.column("id"), pa.array([s.view(np.int64) for s in shingles(b.column("text"), width)], pa.list_(pa.int64()))], ["id", "s"])

    return map_arrow(docs.select("id", "text"), run, "id long, s array<long>")


def only(docs: DataFrame, ids: DataFrame, how: str = "left_semi") -> DataFrame:
    """docs with (or, by left_anti, without) these ids. The ids are broadcast behind a check of their number."""
    return docs.join(F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids, "id", how)


def possible(pairs: DataFrame, bits: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose bitmaps (id, n, bits) leave room for enough overlap."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n = b.column("n").to_numpy() + b.column("m").to_numpy()
            differ = np.array([differing(x, y) for x, y in zip(b.column("x").to_pylist(), b.column("y").to_pylist())], np.int64)
            # with d columns apart, the overlap is (n - d) / 2 and the union (n + d) / 2
            yield b.select(["a", "b"]).filter(pa.array(100 * (n - differ) >= percent * (n + differ)))

    met = pairs.join(bits.toDF("a", "n", "x"), "a").join(bits.toDF("b", "m", "y"), "b")
    return map_arrow(met, run, "a long, b long")


def verified(docs: DataFrame, pairs: DataFrame, width: int, percent: int) -> DataFrame:
    """Pairs (a, b) whose overlap is enough. A row of b travels to its pivot a; both are cut from the texts again."""
    texts = only(docs, pairs.select(F.explode(F.array("a", "b")).alias("id")).distinct())
    left, right = sets_of(texts, width), sets_of(texts, width)
    met = pairs.join(right.withColumnRenamed("id", "b").withColumnRenamed("s", "t"), "b").join(left.withColumnRenamed("id", "a"), "a")
    both = F.size(F.array_intersect("s", "t"))
    return materialize(met.where(100 * both >= percent * (F.size("s") + F.size("t") - both)).select("a", "b"), "links").distinct()


def components(links: DataFrame, start: DataFrame | None = None) -> DataFrame:
    """v, c: the smallest id that each linked id reaches. Labels spread along links and jump to their label's label."""
    both = materialize(links.select("a", "b").union(links.select("b", "a")).toDF("v", "w"), "edges")
    labels = both.select("v").distinct().withColumn("c", F.col("v"))
    if start is not None:
        labels = labels.drop("c").join(start, "v", "left").select("v", F.coalesce("c", "v").alias("c"))
    labels = materialize(labels, "labels")
    while True:
        heard = both.join(labels.withColumnRenamed("v", "w"), "w").groupBy("v").agg(F.min("c").alias("m"))
        # a label that hears of a smaller one tells its whole component
        told = labels.join(heard, "v").groupBy("c").agg(F.min("m").alias("m"))
        now = labels.join(told, "c").select("v", F.least("c", "m").alias("n"), "c")
        now = materialize(now, "labels")
        if now.where("n <> c").isEmpty():
            return labels
        step = now.select("v", F.col("n").alias("c"))
        # the label's own label
        jump = step.withColumnRenamed("v", "x").withColumnRenamed("c", "y")
        labels = materialize(step.join(jump, F.col("c") == F.col("x"), "left").select("v", F.least("c", F.coalesce("y", "c")).alias("c")), "labels")


def bounded(percent: int):
    """Whether rows of n, m columns, r, s of them from a block's column on, can be similar enough if it is the first that they share.

    Rows that share an earlier one meet in its block, which is among those multiplied: an earlier column is in a prefix too.
    As r <= n and s <= m, this bounds the ratio of sizes as well.
    """
    most = F.least("r", "s")
    return 100 * most >= percent * (F.col("n") + F.col("m") - most)


def with_block(rows: DataFrame, what: Column, name: str) -> DataFrame:
    """rows (h, hot, ...) with an aggregate over their block. Hot blocks aren't gathered: each task adds up its part, and the sums (MOST_HOT at most) come back by broadcast."""
    cold = rows.where("not hot").withColumn(name, what.over(Window.partitionBy("h")))
    hot = rows.where("hot")
    return cold.unionByName(hot.join(F.broadcast(hot.groupBy("h").agg(what.alias(name))), "h"))


def mixed_blocks(rows: DataFrame) -> DataFrame:
    """rows (h, hot, c, ...) of blocks that hold more than one component."""
    mixed = rows.groupBy("h", "hot").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo <> hi")
    cold = rows.where("not hot").join(mixed.where("not hot").select("h"), "h", "left_semi")
    return cold.unionByName(rows.where("hot").join(F.broadcast(mixed.where("hot").select("h")), "h", "left_semi"))


def outside_against_all(rows: DataFrame) -> DataFrame:
    """Of each block, the rows outside its largest component with all rows of other components; each such pair once. Hot blocks are salted."""
    largest = rows.groupBy("h", "hot", "c").count().groupBy("h", "hot").agg(F.max(F.struct("count", "c")).alias("x")).select("h", "hot", F.col("x.c").alias("big"))
    named = rows.where("not hot").join(largest.where("not hot").drop("hot"), "h").unionByName(rows.where("hot").join(F.broadcast(largest.where("hot").drop("hot")), "h"))
    salts = F.when(F.col("hot"), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))
    outside = named.where("c <> big").select("h", F.explode(salts).alias("salt"), F.col("id").alias("other"), F.col("n").alias("m"), F.col("r").alias("s"), F.col("c").alias("d"), "big")
    salted = rows.withColumn("salt", F.when(F.col("hot"), F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int")).otherwise(F.lit(0)))
    return salted.join(outside, ["h", "salt"]).where((F.col("c") == F.col("big")) | (F.col("other") < F.col("id")))


def near_duplicates(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id, and n_class (documents with the same set) of each row of docs (doc_id, text)."""
    own = materialize(summaries(docs, width), "sets")
    classes = own.where(F.col("digest").isNotNull()).groupBy("digest").agg(F.min("doc_id").alias("rep"), F.greatest(F.count("doc_id"), F.lit(1)).alias("n_class"), F.count(F.lit(1)).alias("n_rows"))
    classes = materialize(classes, "classes")
    texts = docs.select(F.col("doc_id").cast("long").alias("id"), "text").where(F.col("id").isNotNull() & F.col("text").isNotNull())
    sums = own.agg(F.sum("n_shingles"), F.count(F.lit(1))).collect()[0]
    total = sums[0] or 0
    members = materialize(join_to_groups(own.where(F.col("digest").isNotNull()).select("doc_id", "n_shingles", "digest"), classes, "digest", "n_rows", sums[1], HOT, MOST_HOT).drop("digest", "n_rows"), "members")
    reps = classes.where(F.col("rep").isNotNull()).select(F.col("rep").alias("id"), "digest")
    copies = members.where(F.col("doc_id") != F.col("rep")).select(F.col("doc_id").alias("id")).distinct()
    copies = materialize(copies.join(reps.select("id").distinct(), "id", "left_anti"), "copies")
    leading = only(texts, copies, "left_anti")
    common, hot, shift = common_columns(leading, total, width)
    bits = own.join(reps.withColumnRenamed("id", "doc_id"), ["doc_id", "digest"], "left_semi").select("doc_id", "n_shingles", "bits")
    # a row alone in its block meets no other; hot blocks have more than one anyway
    in_block = F.count(F.lit(1)).over(Window.partitionBy("h", F.when(F.col("hot"), F.col("id"))))
    blocks = materialize(entries(leading, common, hot, shift, width, percent).withColumn("c", in_block).where("hot or c > 1").drop("c"), "blocks", "hot")
    links: list[DataFrame] = []
    done: list[DataFrame] = []
    labels = None
    # a document that has several texts links their classes
    several = members.where(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min("rep").alias("a"), F.max("rep").alias("z")).where("a <> z").select("doc_id", "a")
    several = materialize(several.join(members.select("doc_id", F.col("rep").alias("b")), "doc_id").where("a <> b").select("a", "b").distinct(), "links")
    if not several.isEmpty():
        links.append(several)
        labels = components(several)
    for rank, part in enumerate((blocks.where(F.pmod("h", F.lit(8)) == 0), blocks, blocks)):
        left = part.withColumn("c", F.col("id")) if labels is None else part.join(labels.withColumnRenamed("v", "id"), "id", "left").withColumn("c", F.coalesce("c", "id"))
        if labels is not None:
            left = materialize(mixed_blocks(left), "blocks-left", "hot")
        if rank < 2:
            # some row, then the one with the least beside common columns: the nearest to what its block shares
            pivot = F.min(F.struct((F.xxhash64("id") if rank == 0 else F.col("n") - F.col("k")).alias("x"), "id", "n", "r", "c"))
            met = with_block(left, pivot, "p").select("id", "n", "r", "c", F.col("p.id").alias("other"), F.col("p.n").alias("m"), F.col("p.r").alias("s"), F.col("p.c").alias("d"))
        else:
            met = outside_against_all(left)
        pairs = met.where((F.col("c") != F.col("d")) & (F.col("id") != F.col("other")) & bounded(percent)).select(F.col("other").alias("a"), F.col("id").alias("b")).distinct()
        for before in done:
            pairs = pairs.join(before, ["a", "b"], "left_anti")
        done.append(materialize(pairs, "pairs"))
        pairs = materialize(possible(done[-1], bits, percent), "pairs-possible")
        if pairs.isEmpty():
            continue
        links.append(verified(texts, pairs, width, percent))
        labels = components(reduce(DataFrame.union, links), labels)
    labelled = members.withColumn("c", F.lit(None).cast("long")) if labels is None else members.join(broadcast_if_small(labels.withColumnRenamed("v", "rep")), "rep", "left")
    out = labelled.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("c", "rep")).alias("component_id"), "n_class")
    return out.unionByName(own.where(F.col("digest").isNull()).select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"), F.lit(1).cast("long").alias("n_class")))


def one_of_each(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """The rows of docs, with all columns, whose doc_id is the smallest of its component; of rows that repeat a doc_id one stays, the same in every run."""
    found = materialize(near_duplicates(docs, width, percent).select("doc_id", "component_id"), "near-duplicates")
    gone = found.where("doc_id <> component_id").select("doc_id").distinct()
    repeated = found.where(F.col("doc_id").isNotNull()).groupBy("doc_id").count().where("count > 1").select("doc_id")
    left = docs.join(F.broadcast(gone) if gone.count() <= BROADCAST_IDS else gone, "doc_id", "left_anti").select(docs.columns)
    if repeated.isEmpty():
        return left
    repeated = broadcast_if_small(repeated, BROADCAST_IDS)
    # equal rows are taken together first, so a row that repeats very often is added up before it is shuffled
    first = Window.partitionBy("doc_id").orderBy(F.xxhash64(*docs.columns), *(c for c, kind in docs.dtypes if not kind.startswith("map")))
    once = left.join(repeated, "doc_id", "left_semi").select(docs.columns).distinct().withColumn("_first", F.row_number().over(first)).where(F.col("_first") == 1)
    return left.join(repeated, "doc_id", "left_anti").select(docs.columns).unionByName(once.select(docs.columns))


def op6_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text"))


OP6_SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
g AS (SELECT DISTINCT doc_id, hash(array_to_string(w[a : a + least(len(w), 5) - 1], ' ')) AS s FROM (SELECT doc_id, w, unnest(generate_series(1, greatest(len(w) - 4, 1))) AS a FROM d WHERE len(w) > 0)),
sizes AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
shared AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS o FROM g x JOIN g y ON x.s = y.s AND x.doc_id < y.doc_id GROUP BY ALL),
links AS (SELECT a, b FROM shared JOIN sizes p ON a = p.doc_id JOIN sizes q ON b = q.doc_id WHERE 100 * o >= 75 * (p.n + q.n - o)),
edges AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach(v, c) AS (SELECT doc_id, doc_id FROM d UNION SELECT b, c FROM reach JOIN edges ON v = a WHERE c < b)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, c AS component_id, coalesce(n_class, 1)::BIGINT AS n_class
FROM d LEFT JOIN sizes USING (doc_id) JOIN (SELECT v, min(c) AS c FROM reach GROUP BY v) ON d.doc_id = v
LEFT JOIN (SELECT doc_id, count(*) OVER (PARTITION BY k) AS n_class FROM (SELECT doc_id, string_agg(s::VARCHAR, ',' ORDER BY s) AS k FROM g GROUP BY doc_id)) USING (doc_id)
"""
