"""Baselines (B1-B6): pairwise distances, the concept matrix, exhaustive ranking, sorted lists with a threshold."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ontorank.operators.distance import combined, total
from ontorank.operators.ontology import Ontology, ancestor_closure, ancestor_lists
from ontorank.operators.pairtrie import BROADCAST_CONCEPTS, best_rows, collection_distance_kernel, nearer, pieces
from ontorank.session import cut, hinted, remembered, share
from ontorank.sources.collections import Collection

#: Lifts of an ontology's concepts that are shared with tasks at once (4 bytes each).
LIFTS = 64_000_000


def pairwise_distance(pairs: DataFrame, o: Ontology, mode: str = "relevance") -> DataFrame:
    """pair_id, dist from all concept pairs of a document and a query: quadratic in their sizes, as the baseline is (B1).

    Pairs of equal queries share a set of concepts, and a concept's distances from a set are taken once, however many documents
    of such pairs hold it. They travel as one list for each concept of a pair.
    """
    p, up = pairs.select("pair_id", "side", "concept_id"), ancestor_closure(o)
    d, q = p.where("side = 'd'").select("pair_id", F.col("concept_id").alias("a")), p.where("side = 'q'")
    asking = cut(q.join(o.concepts.select("concept_id"), "concept_id", "left_semi").groupBy("pair_id").agg(F.array_sort(F.collect_set("concept_id")).alias("bs")))
    sets = cut(asking.select("bs").distinct().withColumn("set_id", F.monotonically_increasing_id()))
    asked = (d if mode == "relevance" else d.distinct()).join(hinted(asking.join(hinted(sets, 100_000), "bs").select("pair_id", "set_id")), "pair_id").repartition("a")
    # the count keeps pair_id, so both uses of `asked` are one exchange
    wanted = asked.groupBy("a", "set_id").agg(F.count("pair_id").alias("n")).where("n > 0").select("a", "set_id")
    lifted = sets.select("set_id", F.posexplode("bs").alias("pos", "b")).join(up.select(F.col("concept_id").alias("b"), F.col("ancestor_id").alias("x"), F.col("up").alias("v")), "b").select("set_id", "pos", "x", "v")
    met = wanted.join(up.select(F.col("concept_id").alias("a"), F.col("ancestor_id").alias("x"), F.col("up").alias("u")), "a").join(hinted(cut(lifted)), ["set_id", "x"])
    each = met.groupBy("a", "set_id", "pos").agg(F.min(F.col("u") + F.col("v")).alias("dist"))
    # a place in the set and its distance are one number, for a list of structs takes three times as many bytes
    of_set = each.groupBy("a", "set_id").agg(F.collect_list(F.shiftleft(F.col("pos").cast("long"), 32) + F.col("dist")).alias("near"))
    of_concept = of_set.groupBy("a").agg(F.map_from_entries(F.collect_list(F.struct("set_id", "near"))).alias("by_set"))
    found = asked.join(of_concept, "a").select("pair_id", F.element_at("by_set", F.col("set_id")).alias("near")).repartition("pair_id")
    hops = lambda x: x.bitwiseAND(F.lit(0xFFFFFFFF))
    to_q = total(found.select("pair_id", F.explode("near").alias("x")).groupBy("pair_id", F.shiftright("x", 32).alias("pos")).agg(F.min(hops(F.col("x"))).alias("dist")))
    return combined(to_q, total(found.select("pair_id", F.array_min(F.transform("near", hops)).alias("dist"))) if mode == "similarity" else None, mode)


def concept_matrix(o: Ontology) -> DataFrame:
    """a, b, dist of all concept pairs (B2): small ontologies only, its size is the square of theirs."""
    up = ancestor_closure(o)
    x = up.select(F.col("concept_id").alias("a"), "ancestor_id", F.col("up").alias("u"))
    return x.join(up.select(F.col("concept_id").alias("b"), "ancestor_id", F.col("up").alias("v")), "ancestor_id").groupBy("a", "b").agg(F.min(F.col("u") + F.col("v")).cast("int").alias("dist"))


def ranked(distances: DataFrame, k: int) -> DataFrame:
    """query_id, rank, doc_id, dist: the k nearest of each query, ties by doc_id."""
    return distances.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("dist", "doc_id"))).where(F.col("rank") <= k).select("query_id", "rank", "doc_id", "dist")


def shared_lifts(o: Ontology, queries: DataFrame, cells: int = LIFTS) -> tuple | None:
    """Lifts to ancestors of queries' concepts as tasks get them, and the queries' own; None where there are more of them than `cells`.

    Executors pick them from the concepts' lists of ancestors; they go to the driver as numbers, without a row for each.
    """
    spark, up = queries.sparkSession, ancestor_closure(o)
    asked = queries.join(up, "concept_id").select("query_id", F.col("concept_id").alias("origin"), "ancestor_id", "up").collect()
    number = {a: i for i, a in enumerate(sorted({r["ancestor_id"] for r in asked}))}
    wanted = np.array(list(number), np.int64)
    if remembered(spark, (*o.key, "lifts in all"), up.count) > cells:
        numbered = F.broadcast(spark.createDataFrame(pa.table({"ancestor_id": wanted})))
        if up.join(numbered, "ancestor_id", "left_semi").count() > cells:
            return None
    origins: dict[tuple[int, int], tuple[list, list]] = {}
    least = {r["query_id"]: np.full(len(number), 1 << 14, np.int16) for r in asked}
    for r in asked:
        at, u = number[r["ancestor_id"]], r["up"]
        for x, y in zip(origins.setdefault((r["query_id"], r["origin"]), ([], [])), (at, u)):
            x.append(y)
        least[r["query_id"]][at] = min(least[r["query_id"]][at], u)
    lists = [(q, np.array(x), np.array(u, np.int16)[:, None]) for (q, _), (x, u) in origins.items()]
    kind = np.int16 if len(number) < 1 << 15 else np.int32

    def met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches if len(wanted) else ():
            held, of = b.column("lifts").flatten(), np.repeat(np.arange(b.num_rows), np.diff(b.column("lifts").offsets.to_numpy()))
            ancestors = held.field("ancestor_id").to_numpy()
            no = np.minimum(np.searchsorted(wanted, ancestors), len(wanted) - 1)
            there = wanted[no] == ancestors
            no, hops, count = no[there], held.field("up").to_numpy()[there].astype(np.int16), np.bincount(of[there], minlength=b.num_rows)
            some = np.flatnonzero(count)
            ends = np.concatenate(([0], np.cumsum(count[some])))
            near = np.array([np.minimum.reduceat(x[no] + hops, ends[:-1]) for x in least.values()], np.int16).T if len(some) else np.empty((0, len(least)), np.int16)
            each = lambda x, e: pa.ListArray.from_arrays(pa.array(e, pa.int32()), pa.array(x))
            yield pa.RecordBatch.from_arrays([b.column("concept_id").take(pa.array(some)), each(no.astype(kind), ends), each(hops, ends), each(near.ravel(), np.arange(len(some) + 1) * len(least))], ["concept_id", "nos", "hops", "near"])

    table = ancestor_lists(o).mapInArrow(met, f"concept_id long, nos array<{'smallint' if kind is np.int16 else 'int'}>, hops array<smallint>, near array<smallint>").toArrow()
    table = table.combine_chunks()  # one step at a time: the driver holds two copies, not three
    table = table.sort_by("concept_id")
    pa.default_memory_pool().release_unused()
    table = table.combine_chunks()
    column = lambda name: table.column(name).chunk(0) if table.num_rows else pa.array([], table.schema.field(name).type)
    ids, first = column("concept_id").to_numpy(), column("nos").offsets.to_numpy()
    near = column("near").flatten().to_numpy().reshape(len(ids), len(least))
    no, hops = column("nos").flatten().to_numpy(), column("hops").flatten().to_numpy()
    shared = share(spark, (ids, first, no, hops, {q: i for i, q in enumerate(least)}, near))
    del table, ids, first, near, no, hops
    pa.default_memory_pool().release_unused()
    return shared, lists, least, len(number)


def met_documents(b: pa.RecordBatch, ids: np.ndarray, width: int, cells: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Blocks of the documents (doc_id, concepts) that have a concept among ids: their rows in the batch, the places of these concepts, and how many each has."""
    concepts, sizes = b.column("concepts").flatten().to_numpy(), np.diff(b.column("concepts").offsets.to_numpy())
    at = np.concatenate(([0], np.cumsum(sizes)))
    for x, y in pieces(width + 64 * sizes, cells) if len(ids) else ():
        mine = concepts[at[x] : at[y]]
        place = np.minimum(np.searchsorted(ids, mine), len(ids) - 1)
        known = ids[place] == mine
        n = np.bincount(np.repeat(np.arange(y - x), sizes[x:y])[known], minlength=y - x)
        rows = np.flatnonzero(n)
        if len(rows):
            yield rows + x, place[known], n[rows]


def least_distances(near: np.ndarray, place: np.ndarray, n: np.ndarray, n_q: int) -> np.ndarray:
    """What documents are at least away from a query of n_q concepts, of whose field `near` is: exact on their side, and a hop for each concept that they lack."""
    hops, begins = near[place], np.cumsum(n) - n
    held = np.add.reduceat(hops == 0, begins, dtype=np.int64)
    return (n_q - held) / n_q + np.add.reduceat(hops, begins, dtype=np.int64) / n


def lift_search(collection: Collection, lifts: tuple, k: int, mode: str, cells: int = 8_000_000, wanted: DataFrame | None = None, within: dict[int, float] | None = None) -> DataFrame:
    """Every document lifted to its ancestors and met by the queries' lifts, in tasks that keep the k nearest of each query.

    Nothing is shuffled but results. wanted: the (query_id, doc_id) to be met, if not all. within: meet only documents that are
    no farther than this by `least_distances`, for each query. cells: of a table of ancestors and documents that a task holds.
    """
    spark, (shared, lists, least, width) = collection.postings.sparkSession, lifts
    similar, stated, some = mode == "similarity", wanted is not None, wanted is not None or within is not None
    documents = collection.forward
    if stated:
        documents = documents.join(F.broadcast(wanted.groupBy("doc_id").agg(F.collect_set("query_id").alias("asked"))), "doc_id")
    n_q: dict[int, int] = {}
    for q, _, _ in lists:
        n_q[q] = n_q.get(q, 0) + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, first, no, hops, column, near = shared.value
        best: dict[int, tuple] = {}
        longest = int(hops.max(initial=0))
        for b in batches:
            for rows, place, n in met_documents(b, ids, width, cells):
                mine = dict.fromkeys(n_q, slice(None))
                if stated:
                    asked = b.column("asked").take(pa.array(rows))
                    of_row, of_query = np.repeat(np.arange(len(rows)), np.diff(asked.offsets.to_numpy())), asked.flatten().to_numpy()
                    mine = {int(q): np.sort(of_row[of_query == q]) for q in np.unique(of_query)}
                elif within is not None:
                    mine = {q: np.flatnonzero(least_distances(near[:, column[q]], place, n, n_q[q]) <= x) for q, x in within.items()}
                if some:  # go on with the documents that a query asks for
                    use = np.zeros(len(rows), bool)
                    for x in mine.values():
                        use[x] = True
                    if not use.any():
                        continue
                    moved = np.cumsum(use) - 1
                    mine, place = {q: moved[x] for q, x in mine.items() if len(x)}, place[np.repeat(use, n)]
                    rows, n = rows[use], n[use]
                docs, doc, begins = b.column("doc_id").to_numpy()[rows], np.repeat(np.arange(len(rows)), n), np.cumsum(n) - n
                of = first[place + 1] - first[place]
                flat = np.repeat(first[place] - np.cumsum(of) + of, of) + np.arange(of.sum())
                cell, h = no[flat].astype(np.int64) * len(rows) + np.repeat(doc, of), hops[flat]
                low = np.full(width * len(rows), 1 << 14, np.int16)
                for x in range(longest, -1, -1):  # the least comes last
                    low[cell[h == x]] = x
                low, total = low.reshape(width, len(rows)), {}
                for q, x, u in lists:
                    if q in mine:
                        dist = ((low[np.ix_(x, mine[q])] if some else low[x]) + u).min(axis=0)
                        total[q] = total.get(q, 0) + dist.astype(np.int64)
                for q, s in total.items():
                    dist = s.astype(float)
                    if similar:
                        dist = s / n_q[q] + (np.add.reduceat(near[:, column[q]][place], begins, dtype=np.int64) / n)[mine[q]]
                    best[q] = nearer(best.get(q), dist, docs[mine[q]], k)
        yield from best_rows(best)

    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(4 << 20))
    return ranked(documents.mapInArrow(run, "query_id long, doc_id long, dist double"), k)


def exhaustive_search(o: Ontology, collection: Collection, queries: DataFrame, k: int = 10, mode: str = "relevance", method: str = "lift") -> DataFrame:
    """Every document's distance from every query, then the k nearest (B3), without any pruning.

    method lift: documents are lifted to their ancestors once, whatever the number of queries, and met by the queries' lifts,
    in tasks where the ontology's lifts are few enough to be shared, else by joins.
    method pairtrie: the pair trie of every document and query, as the paper's baseline has it, by the kernel: in set form its
    rows, one for each prefix of each address of each pair, took more disk than several inputs.
    """
    queries = queries.select("query_id", "concept_id").distinct()
    if method == "lift":
        if lifts := shared_lifts(o, queries):
            return lift_search(collection, lifts, k, mode)
        up = ancestor_closure(o)
        lifted = queries.join(up, "concept_id").select("query_id", F.col("concept_id").alias("origin"), "ancestor_id", F.col("up").alias("u"))
        low = collection.postings.join(up, "concept_id").groupBy("doc_id", "ancestor_id").agg(F.min("up").alias("low"))
        near = low.join(hinted(lifted), "ancestor_id").groupBy("query_id", "doc_id", "origin").agg(F.min(F.col("u") + F.col("low")).alias("dist"))
        found = near.groupBy("query_id", "doc_id").agg(F.sum("dist").alias("s"), F.count(F.lit(1)).alias("n"))
        if mode == "relevance":
            return ranked(found.select("query_id", "doc_id", F.col("s").cast("double").alias("dist")), k)
        least = lifted.groupBy("query_id", "ancestor_id").agg(F.min("u").alias("u"))
        back = collection.postings.join(up, "concept_id").join(hinted(least), "ancestor_id").groupBy("query_id", "doc_id", "concept_id").agg(F.min(F.col("u") + F.col("up")).alias("dist"))
        other = back.groupBy("query_id", "doc_id").agg(F.sum("dist").alias("ds"), F.count(F.lit(1)).alias("dn"))
        return ranked(found.join(other, ["query_id", "doc_id"]).select("query_id", "doc_id", (F.col("s") / F.col("n") + F.col("ds") / F.col("dn")).alias("dist")), k)
    return ranked(collection_distance_kernel(collection.forward, queries, o, mode, k), k)


def distance_lists(o: Ontology, collection: Collection, concepts: DataFrame) -> DataFrame:
    """concept_id, doc_id, dist, rank: for each concept asked for (concept_id) all documents by distance."""
    up = ancestor_closure(o)
    targets = concepts.select("concept_id").distinct().join(up, "concept_id")
    met = up.join(hinted(targets.select("ancestor_id").distinct()), "ancestor_id", "left_semi")
    # bare postings are dealt by document, so the rows for each ancestor need no shuffle where the closure is broadcast
    low = collection.postings.repartition("doc_id").join(hinted(met), "concept_id").groupBy("doc_id", "ancestor_id").agg(F.min("up").alias("low"))
    d = targets.join(low, "ancestor_id").groupBy("concept_id", "doc_id").agg(F.min(F.col("up") + F.col("low")).cast("int").alias("dist"))
    return d.withColumn("rank", F.row_number().over(Window.partitionBy("concept_id").orderBy("dist", "doc_id")))


def threshold_search(lists: DataFrame, queries: DataFrame, k: int = 10) -> tuple[DataFrame, DataFrame]:
    """The threshold algorithm for relevance over sorted lists (B5): top k, and accesses (query_id, depth, sorted_accesses, random_accesses).

    In lockstep, each new document's distance is summed by random access. It stops at the first depth where k documents seen
    are no farther than the sum of the list heads. All depths are judged in one pass of windows; ties go to smaller doc_id
    among documents seen.
    """
    mine = lists.join(queries.select("query_id", "concept_id").distinct(), "concept_id")
    seen = mine.groupBy("query_id", "doc_id").agg(F.sum("dist").cast("double").alias("dist"), F.min("rank").alias("first"), F.count(F.lit(1)).alias("lists"))
    heads = mine.groupBy("query_id", "rank").agg(F.sum("dist").cast("double").alias("head"))
    # a document is settled from the depth where it is seen and the heads' sum has come up to its distance; distances are
    # whole numbers of hops, so a query has no more different sums than its size times the longest distance
    reach = heads.groupBy("query_id", "head").agg(F.min("rank").alias("depth")).groupBy("query_id").agg(F.array_sort(F.collect_list(F.struct("head", "depth"))).alias("steps"))
    depth = F.array_min(F.transform(F.filter("steps", lambda x: x["head"] >= F.col("dist")), lambda x: x["depth"]))
    at = seen.join(F.broadcast(reach), "query_id").select("query_id", "doc_id", "dist", "first", depth.alias("depth"))
    last = mine.groupBy("query_id").agg(F.max("rank").alias("end"))
    settled = at.join(last, "query_id").select("query_id", "doc_id", "dist", "first", F.greatest("first", F.coalesce("depth", "end")).alias("settled"))
    stop = settled.withColumn("n", F.row_number().over(Window.partitionBy("query_id").orderBy("settled", "doc_id"))).where(F.col("n") <= k).groupBy("query_id").agg(F.max("settled").alias("stop"))
    found = settled.join(stop, "query_id").where(F.col("first") <= F.col("stop"))
    n = queries.select("query_id", "concept_id").distinct().groupBy("query_id").agg(F.count(F.lit(1)).alias("n_q"))
    cost = found.groupBy("query_id", "stop").agg(F.count(F.lit(1)).alias("docs")).join(n, "query_id").select("query_id", F.col("stop").alias("depth"), (F.col("stop") * F.col("n_q")).alias("sorted_accesses"), (F.col("docs") * (F.col("n_q") - 1)).alias("random_accesses"))
    return ranked(found.select("query_id", "doc_id", "dist"), k), cost


def threshold_similarity_cost(o: Ontology, collection: Collection, queries: DataFrame, depth: int) -> DataFrame:
    """query_id, sorted_accesses, met, list_reads: what the same algorithm would read for similarity.

    queries: query_id, a document of the collection, and concept_id. Read `depth` deep, the query's lists meet documents; for
    each, the lists of all its own concepts are read down to the query's document. A list's order is by distance, then doc_id.
    """
    up = ancestor_closure(o)
    lists = distance_lists(o, collection, queries)
    n = queries.select("query_id", "concept_id").distinct()
    met = cut(lists.where(F.col("rank") <= depth).join(n, "concept_id").select("query_id", "doc_id").distinct())
    asked = cut(met.join(collection.postings, "doc_id").select("query_id", "doc_id", "concept_id"))
    # the query document's own place in each of those lists: how many documents come before it
    wanted = cut(asked.select("concept_id").distinct().join(up, "concept_id"))
    own = collection.postings.join(hinted(n.select(F.col("query_id").alias("doc_id")).distinct()), "doc_id", "left_semi").join(up, "concept_id").groupBy(F.col("doc_id").alias("query_id"), "ancestor_id").agg(F.min("up").alias("low"))
    places = asked.select("query_id", "concept_id").distinct().join(wanted, "concept_id").join(own, ["query_id", "ancestor_id"]).groupBy("query_id", "concept_id").agg(F.min(F.col("up") + F.col("low")).alias("mine"))
    rank = list_places(o, collection, wanted, places)
    reads = asked.join(rank, ["query_id", "concept_id"]).groupBy("query_id").agg(F.countDistinct("doc_id").alias("met"), F.sum("reads").alias("list_reads"))
    accesses = n.groupBy("query_id").agg((F.count(F.lit(1)) * depth).alias("sorted_accesses"))
    return accesses.join(reads, "query_id").select("query_id", "sorted_accesses", "met", "list_reads")


def list_places(o: Ontology, collection: Collection, wanted: DataFrame, places: DataFrame, cells: int = 8_000_000) -> DataFrame:
    """query_id, concept_id, reads: how many documents stand in the concept's list up to the query's document, itself too.

    wanted: concept_id, ancestor_id, up of the lists' concepts; places: query_id, concept_id, mine (the query document's distance).
    Both are small and go to every task, which counts its documents list by list; no row is made for a document and a list.
    cells: of a table of ancestors and documents that a task holds.
    """
    asks = [(r["query_id"], r["concept_id"], r["mine"]) for r in places.collect()]
    above: dict[int, list[tuple[int, int]]] = {}
    number: dict[int, int] = {}
    for r in wanted.collect():
        above.setdefault(r["concept_id"], []).append((number.setdefault(r["ancestor_id"], len(number)), r["up"]))
    spark = places.sparkSession
    numbered = spark.createDataFrame(list(number.items()), "ancestor_id long, no int")
    lifts = ancestor_closure(o).join(hinted(numbered), "ancestor_id").groupBy("concept_id").agg(F.collect_list(F.struct("no", "up")).alias("lifts"))
    docs = collection.postings.repartition("doc_id").join(hinted(lifts, BROADCAST_CONCEPTS), "concept_id").groupBy("doc_id").agg(F.flatten(F.collect_list("lifts")).alias("lifts"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reads, far, step = np.zeros(len(asks), np.int64), np.int32(1 << 30), max(1, cells // max(1, len(number)))
        of: dict[int, list[int]] = {}
        for i, (_, c, _) in enumerate(asks):
            of.setdefault(c, []).append(i)
        lists = [(np.array([x for x, _ in above[c]]), np.array([[u] for _, u in above[c]], np.int32), mine) for c, mine in of.items()]
        for b in batches:
            for at in range(0, b.num_rows, step):
                part = b.slice(at, step)
                ids, held = part.column("doc_id").to_numpy(), part.column("lifts").flatten()
                no, up = held.field("no").to_numpy(), held.field("up").to_numpy()
                doc = np.repeat(np.arange(len(ids)), np.diff(part.column("lifts").offsets.to_numpy()))
                low = np.full((len(number), len(ids)), far, np.int32)
                order = np.argsort(-up, kind="stable")  # of several lifts the least is written last
                low[no[order], doc[order]] = up[order]
                for x, u, mine in lists:
                    dist = (low[x] + u).min(axis=0)
                    for i in mine:
                        query, _, least = asks[i]
                        reads[i] += np.count_nonzero((dist < least) | (dist == least) & (ids <= query))
        yield pa.RecordBatch.from_arrays([pa.array([a[0] for a in asks], pa.int64()), pa.array([a[1] for a in asks], pa.int64()), pa.array(reads)], ["query_id", "concept_id", "reads"])

    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(4 << 20))
    return docs.mapInArrow(run, "query_id long, concept_id long, reads long").groupBy("query_id", "concept_id").agg(F.sum("reads").alias("reads"))
