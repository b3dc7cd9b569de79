"""The path-compressed pair trie over one document and one query (A5-A14), for many pairs at once.

Set form: all addresses of a pair are sorted once; the trie's nodes are the concepts' addresses and the common prefixes of
neighbours, for branch points of sorted strings lie between neighbours. Distances need no walk over edges: every address is
there, so lifting each concept along its own prefixes that are nodes is the upward sweep, and taking the least lift at the
prefixes of a target is the downward one.

Kernel form: the same for one pair in plain Python, for small probe sets, run by Arrow batches.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ontorank.operators.distance import combined, total
from ontorank.operators.ontology import Ontology, address_lists, path_addresses
from ontorank.session import remembered, share

#: Concepts, at most, of an ontology whose addresses are broadcast.
BROADCAST_CONCEPTS = 200_000
#: Numbers that are shared with tasks at once (8 for a concept of the ontology and one of a query), and that a task works on at once.
CELLS, TASK_CELLS = 64_000_000, 8_000_000


def common_prefix(a: Column, b: Column) -> Column:
    """The longest common prefix of two addresses."""
    same = F.zip_with(a, b, lambda x, y: x.eqNullSafe(y))
    # positions up to the first that differs; zip_with pads the shorter with nulls, which differ
    first = F.coalesce(F.nullif(F.array_position(same, False), F.lit(0)), F.size(same) + 1)
    return F.slice(a, F.lit(1), (first - 1).cast("int"))


def pair_addresses(pairs: DataFrame, addresses: DataFrame) -> DataFrame:
    """pair_id, concept_id, addr, is_doc, is_qry: a row for each address of each concept of either side."""
    sides = pairs.groupBy("pair_id", "concept_id").agg(F.max(F.col("side") == "d").alias("is_doc"), F.max(F.col("side") == "q").alias("is_qry"))
    return sides.join(addresses, "concept_id")


def pair_trie_nodes(pairs: DataFrame, addresses: DataFrame) -> DataFrame:
    """pair_id, addr, concept_id, is_doc, is_qry: the trie's nodes by address, the root among them."""
    own = pair_addresses(pairs, addresses)
    before = Window.partitionBy("pair_id").orderBy("addr")
    branch = own.select("pair_id", "addr", F.lag("addr").over(before).alias("last")).where("last is not null").select("pair_id", common_prefix(F.col("last"), F.col("addr")).alias("addr"))
    root = own.select("pair_id").distinct().select("pair_id", F.array().cast("array<int>").alias("addr"))
    places = own.select("pair_id", "addr").union(branch).union(root).distinct()
    named = places.join(addresses, "addr")
    sides = own.select("pair_id", "concept_id", "is_doc", "is_qry").distinct()
    return named.join(sides, ["pair_id", "concept_id"], "left").select("pair_id", "addr", "concept_id", F.coalesce("is_doc", F.lit(False)).alias("is_doc"), F.coalesce("is_qry", F.lit(False)).alias("is_qry"))


def prefixes(addr: str, least: int = 0) -> Column:
    """All prefixes of an address, the empty one first; itself too."""
    return F.transform(F.sequence(F.lit(0), F.size(addr)), lambda k: F.slice(F.col(addr), F.lit(1), k))


def pair_trie_edges(nodes: DataFrame) -> DataFrame:
    """pair_id, parent, child, len by concept: a node's parent is its longest proper prefix that is a node."""
    up = nodes.where(F.size("addr") > 0).select("pair_id", F.col("concept_id").alias("child"), "addr", F.explode(F.slice(prefixes("addr"), F.lit(1), F.size("addr"))).alias("p"))
    met = up.join(nodes.select("pair_id", F.col("addr").alias("p"), F.col("concept_id").alias("parent")), ["pair_id", "p"])
    best = met.groupBy("pair_id", "child", "addr").agg(F.max(F.struct(F.size("p").alias("k"), "parent")).alias("x"))
    return best.select("pair_id", F.col("x.parent").alias("parent"), "child", (F.size("addr") - F.col("x.k")).alias("len")).distinct()


def sweep(nodes: DataFrame, source: str, target: str) -> DataFrame:
    """pair_id, concept_id, dist: of each concept of the target side to the nearest of the source side. source, target: is_doc or is_qry."""
    held = nodes.select("pair_id", "addr", F.col("concept_id").alias("at"))
    lifted = nodes.where(F.col(source) | F.col(target)).select("pair_id", "concept_id", source, target, F.size("addr").alias("k"), F.explode(prefixes("addr")).alias("addr")).join(held, ["pair_id", "addr"])
    lifted = lifted.groupBy("pair_id", "concept_id", source, target, "at").agg(F.min(F.col("k") - F.size("addr")).alias("up"))
    low = lifted.where(source).groupBy("pair_id", "at").agg(F.min("up").alias("low"))
    return lifted.where(target).join(low, ["pair_id", "at"]).groupBy("pair_id", "concept_id").agg(F.min(F.col("up") + F.col("low")).cast("int").alias("dist"))


def pair_distance(pairs: DataFrame, o: Ontology, mode: str = "relevance") -> DataFrame:
    """pair_id, dist by the pair trie, set form."""
    nodes = pair_trie_nodes(pairs.select("pair_id", "side", "concept_id").distinct(), path_addresses(o))
    q = total(sweep(nodes, "is_doc", "is_qry"))
    return combined(q, total(sweep(nodes, "is_qry", "is_doc")) if mode == "similarity" else None, mode)


def radix_dag(documents: DataFrame, o: Ontology) -> DataFrame:
    """doc_id, parent, child, len: the compressed DAG of single documents (A5), where only branch points and documents' concepts without a branch above are kept.

    documents: doc_id, concept_id. A document's node with one child that is no branch is merged into the edge to that child.
    """
    pairs = documents.select(F.col("doc_id").alias("pair_id"), F.lit("d").alias("side"), "concept_id").distinct()
    return pair_trie_edges(pair_trie_nodes(pairs, path_addresses(o))).withColumnRenamed("pair_id", "doc_id")


class RadixDag:
    """One trie grown path by path (A8): nodes by concept, edges labelled by address pieces. concept_at finds a branch point's concept."""

    def __init__(self, root: object, concept_at: Callable[[tuple], object]):
        self.root, self.concept_at, self.edges = root, concept_at, {root: {}}

    def insert_path(self, concept: object, addr: tuple) -> None:
        at, done = self.root, 0
        self.edges.setdefault(concept, {})
        while done < len(addr):
            rest = addr[done:]
            near = next((label for label in self.edges[at] if label[0] == rest[0]), None)
            if near is None:  # no branch goes that way
                self.edges[at][rest] = concept
                return
            k = 0
            while k < min(len(near), len(rest)) and near[k] == rest[k]:
                k += 1
            below = self.edges[at][near]
            if k < len(near):  # they part within the edge: a node there, new or known
                middle = self.concept_at(addr[: done + k])
                del self.edges[at][near]
                self.edges[at][near[:k]] = middle
                self.edges.setdefault(middle, {})
                if below != middle:
                    self._hang(middle, addr[: done + k], near[k:], below)
                below = middle
            at, done = below, done + k

    def _hang(self, node: object, addr: tuple, label: tuple, below: object) -> None:
        """An edge below a node (addr: one of its addresses) that may have it already, whole, in part, or as a part of another."""
        near = next((x for x in self.edges[node] if x[0] == label[0]), None)
        if near is None:
            self.edges[node][label] = below
            return
        k = 0
        while k < min(len(near), len(label)) and near[k] == label[k]:
            k += 1
        known = self.edges[node][near]
        if k < len(near):  # the known edge goes on or another way: both part at a node there
            middle = below if k == len(label) else self.concept_at(addr + label[:k])
            del self.edges[node][near]
            self.edges[node][near[:k]] = middle
            self.edges.setdefault(middle, {})
            self._hang(middle, addr + near[:k], near[k:], known)
            known = middle
        if k < len(label):
            self._hang(known, addr + label[:k], label[k:], below)

    def triples(self) -> set[tuple]:
        return {(p, c, len(label)) for p, out in self.edges.items() for label, c in out.items()}


def least_lifts(side: list[tuple[int, list[tuple]]]) -> dict[tuple, int]:
    """Each prefix of a side's addresses with the fewest hops down to the side; side: (concept, addresses)."""
    least: dict[tuple, int] = {}
    for _, addrs in side:
        for a in addrs:
            for k in range(len(a), -1, -1):
                p, d = a[:k], len(a) - k
                if least.get(p, d + 1) <= d:
                    break  # whoever set it has set all above
                least[p] = d
    return least


def nearest_by(side: list[tuple[int, list[tuple]]], least: dict[tuple, int]) -> dict[int, int]:
    """For each concept of a side the distance to the other one, whose least lifts are given."""
    return {c: min(len(a) - k + least[a[:k]] for a in addrs for k in range(len(a) + 1) if a[:k] in least) for c, addrs in side}


def tree_distances(doc: list[tuple[int, list[tuple]]], qry: list[tuple[int, list[tuple]]]) -> tuple[dict[int, int], dict[int, int]]:
    """For each query concept the nearest document concept's distance, and the other way round; sides: (concept, addresses)."""
    return nearest_by(qry, least_lifts(doc)), nearest_by(doc, least_lifts(qry))


def pair_distance_kernel(pairs: DataFrame, o: Ontology, mode: str = "relevance") -> DataFrame:
    """pair_id, dist by one Python call for each pair over Arrow batches (A14); the pair's addresses are gathered first."""
    own = pairs.select("pair_id", "side", "concept_id").distinct().join(path_addresses(o), "concept_id").groupBy("pair_id", "side", "concept_id").agg(F.collect_list("addr").alias("addrs"))
    each = own.groupBy("pair_id").agg(*(F.collect_list(F.when(F.col("side") == s, F.struct("concept_id", "addrs"))).alias(s) for s in "dq"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for r in b.to_pylist():
                d, q = ([(x["concept_id"], [tuple(a) for a in x["addrs"]]) for x in r[s]] for s in "dq")
                to_q, to_d = tree_distances(d, q)
                s = sum(to_q.values())
                out.append(float(s) if mode == "relevance" else s / len(q) + sum(to_d.values()) / len(d))
            yield pa.RecordBatch.from_arrays([b.column("pair_id"), pa.array(out, pa.float64())], ["pair_id", "dist"])

    return each.mapInArrow(run, "pair_id long, dist double")


def pieces(sizes: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Ranges of rows whose sizes add up to `most`, or a single row."""
    ends, a = np.cumsum(sizes), 0
    while a < len(sizes):
        b = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + most, "right")))
        yield a, b
        a = b


def nearer(best: tuple[np.ndarray, np.ndarray] | None, dist: np.ndarray, docs: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k nearest of those kept before (distances and documents) and more; ties by document."""
    far, of = best or (np.empty(0), np.empty(0, np.int64))
    if len(far) >= k:
        hit = dist <= far[-1]
        dist, docs = dist[hit], docs[hit]
    far, of = np.concatenate((far, dist)), np.concatenate((of, docs))
    order = np.lexsort((of, far))[:k]
    return far[order], of[order]


def best_rows(best: dict[int, tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
    for q, (far, of) in best.items():
        yield pa.RecordBatch.from_arrays([pa.array([q] * len(far), pa.int64()), pa.array(of, pa.int64()), pa.array(far, pa.float64())], ["query_id", "doc_id", "dist"])


def collection_distance_kernel(documents: DataFrame, queries: DataFrame, o: Ontology, mode: str = "relevance", k: int | None = None) -> DataFrame:
    """query_id, doc_id, dist of all documents (doc_id, concepts) from the stated queries (A14), by the pair trie of each document and query.

    k: a task tells the k nearest of its documents for each query, ties by doc_id, not all of them.

    Of a document's trie only the nodes on the queries' addresses matter. They are numbered, each concept's nodes and hops are
    listed once, by executors, and the lists shared with the tasks (some queries' at a time, CELLS); a task keeps the least lift
    at each node for a block of documents. No address goes with a document.
    """
    spark, of_concept = o.edges.sparkSession, address_lists(o)
    asked: dict[int, dict[int, list[tuple]]] = {}
    for r in queries.select("query_id", "concept_id").distinct().join(of_concept, "concept_id").collect():
        asked.setdefault(r["query_id"], {})[r["concept_id"]] = [tuple(a) for a in r["addrs"]]
    if not asked:
        return spark.createDataFrame([], "query_id long, doc_id long, dist double")
    # a concept lists no more nodes than its addresses have prefixes, however many the queries' concepts are
    lengths = F.aggregate("addrs", F.lit(0).cast("long"), lambda s, a: s + F.size(a))
    concepts, most = remembered(spark, (*o.key, "nodes in all"), lambda: of_concept.agg(F.count(F.lit(1)), F.sum(lengths + 1)).collect()[0])
    groups: list[list[int]] = [[]]
    for q in sorted(asked):
        if groups[-1] and min(most, 8 * concepts * sum(len(asked[x]) for x in (*groups[-1], q))) > CELLS:
            groups.append([])
        groups[-1].append(q)
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(4 << 20))
    found = [_by_trie(documents, of_concept, {q: asked[q] for q in g}, mode, k) for g in groups]
    out = found[0]
    for x in found[1:]:
        out = out.union(x)
    return out


def node_lists(addrs: pa.ListArray, steps: tuple[np.ndarray, np.ndarray], n_nodes: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of rows of addresses (a concept's each), the trie's nodes on them with the fewest hops down to the concept: row, node, hops, in order.

    steps: parent node << 32 | ordinal, sorted, and the node that it leads to; the root is node 0.
    """
    keys, to = steps
    paths, of = addrs.flatten(), np.repeat(np.arange(len(addrs)), np.diff(addrs.offsets.to_numpy()))
    ordinals, lengths = paths.flatten().to_numpy().astype(np.int64), np.diff(paths.offsets.to_numpy())
    begins = np.cumsum(lengths) - lengths
    alive, node, found = np.arange(len(lengths)), np.zeros(len(lengths), np.int64), []
    for depth in range(int(lengths.max(initial=0)) + 1):
        found.append((of[alive] * n_nodes + node, lengths[alive] - depth))
        longer = lengths[alive] > depth
        alive, node = alive[longer], node[longer]
        if not len(keys) or not len(alive):
            break  # nor is any longer prefix a node
        key = node << 32 | ordinals[begins[alive] + depth]
        place = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
        there = keys[place] == key
        alive, node = alive[there], to[place[there]]
    at, hops = (np.concatenate(x) for x in zip(*found))
    order = np.lexsort((hops, at))
    at, hops = at[order], hops[order]
    first = np.concatenate(([True], at[1:] != at[:-1])) if len(at) else np.empty(0, bool)
    return at[first] // n_nodes, at[first] % n_nodes, hops[first]


def _by_trie(documents: DataFrame, of_concept: DataFrame, asked: dict[int, dict[int, list[tuple]]], mode: str, k: int | None) -> DataFrame:
    spark, number = documents.sparkSession, {(): 0}
    lifts: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
    for q, side in asked.items():
        for c, addrs in side.items():
            least = least_lifts([(c, addrs)])
            lifts.setdefault(q, []).append((np.array([number.setdefault(p, len(number)) for p in least]), np.array([[x] for x in least.values()], np.int16)))
    n_nodes, far = len(number), 1 << 14
    down = sorted((number[p[:-1]] << 32 | p[-1], no) for p, no in number.items() if p)
    steps = np.array([x for x, _ in down], np.int64), np.array([x for _, x in down], np.int64)
    short = n_nodes < 1 << 15

    def lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            row, node, hops = node_lists(b.column("addrs"), steps, n_nodes)
            ends = pa.array(np.concatenate(([0], np.cumsum(np.bincount(row, minlength=b.num_rows)))), pa.int32())
            yield pa.RecordBatch.from_arrays([b.column("concept_id"), pa.ListArray.from_arrays(ends, pa.array(node, pa.int16() if short else pa.int32())), pa.ListArray.from_arrays(ends, pa.array(hops, pa.int16()))], ["concept_id", "nos", "hops"])

    held = of_concept.mapInArrow(lists, f"concept_id long, nos array<{'smallint' if short else 'int'}>, hops array<smallint>").toArrow()
    held = held.combine_chunks()  # one step at a time: the driver holds two copies, not three
    held = held.sort_by("concept_id")
    pa.default_memory_pool().release_unused()
    held = held.combine_chunks()
    column = lambda name: held.column(name).chunk(0)
    ids, starts = column("concept_id").to_numpy(), column("nos").offsets.to_numpy()
    nos, hops = column("nos").flatten().to_numpy(), column("hops").flatten().to_numpy()
    back = {}
    if mode == "similarity":
        for q, origins in lifts.items():
            low = np.full(n_nodes, far, np.int16)
            for no, up in origins:
                low[no] = np.minimum(low[no], up[:, 0])
            back[q] = np.minimum.reduceat(low[nos] + hops, starts[:-1])
    shared, longest = share(spark, (ids, starts, nos, hops, back)), int(hops.max())
    del held, ids, starts, nos, hops, back
    pa.default_memory_pool().release_unused()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, starts, nos, hops, back = shared.value
        best: dict[int, tuple] = {}
        for b in batches:
            doc_ids, concepts, sizes = b.column("doc_id").to_numpy(), b.column("concepts").flatten().to_numpy(), np.diff(b.column("concepts").offsets.to_numpy())
            at = np.concatenate(([0], np.cumsum(sizes)))
            for x, y in pieces(n_nodes + 64 * sizes, TASK_CELLS):
                mine = concepts[at[x] : at[y]]
                place = np.minimum(np.searchsorted(ids, mine), len(ids) - 1)
                known = ids[place] == mine
                doc, place = np.repeat(np.arange(y - x), sizes[x:y])[known], place[known]
                n = starts[place + 1] - starts[place]
                e = np.repeat(starts[place] - np.cumsum(n) + n, n) + np.arange(n.sum())
                node, hop = nos[e].astype(np.int64) * (y - x) + np.repeat(doc, n), hops[e]
                low = np.full(n_nodes * (y - x), far, np.int16)
                for up in range(longest, -1, -1):  # of several lifts the least is written last
                    low[node[hop == up]] = up
                low, n_d = low.reshape(n_nodes, y - x), np.bincount(doc, minlength=y - x)
                there = n_d > 0
                for q, origins in lifts.items():
                    s = sum((low[no] + up).min(axis=0).astype(np.int64) for no, up in origins)[there]
                    dist = s.astype(float) if mode == "relevance" else s / len(origins) + np.bincount(doc, back[q][place], y - x)[there] / n_d[there]
                    if k is None:
                        yield from best_rows({q: (dist, doc_ids[x:y][there])})
                    else:
                        best[q] = nearer(best.get(q), dist, doc_ids[x:y][there], k)
        yield from best_rows(best)

    return documents.mapInArrow(run, "query_id long, doc_id long, dist double")


def trie_size(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """pair_id, n_nodes, n_addresses, n_edges."""
    n = nodes.groupBy("pair_id").agg(F.countDistinct("concept_id").alias("n_nodes"), F.count(F.lit(1)).alias("n_addresses"))
    return n.join(edges.groupBy("pair_id").agg(F.count(F.lit(1)).alias("n_edges")), "pair_id")
