"""Ontologies: validation, path addresses, depth, ancestor closure, radix DAG lookups."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ontorank.schemas import CONCEPTS, EDGES, check
from ontorank.session import BROADCAST_ROWS, cut, kept, remembered

#: Edges between concepts with children that the driver climbs by itself; pairs of such concepts and ancestors that it tells.
INNER_EDGES, INNER_PAIRS = 500_000, BROADCAST_ROWS


class OntologyError(ValueError):
    pass


@dataclass
class Ontology:
    """concepts(concept_id, name, kind), edges(parent, child, ordinal, edge_type), root. key: for what is computed once."""

    concepts: DataFrame
    edges: DataFrame
    root: int
    key: tuple

    @classmethod
    def from_edges(cls, concepts: DataFrame, edges: DataFrame, key: tuple, edge_types: tuple[str, ...] = ("is_a",), validate: bool = True) -> Ontology:
        """One root, no cycle, no concept out of the root's reach; else OntologyError. Edges of other types are left out."""
        spark = edges.sparkSession
        e = kept(spark, (*key, "edges", edge_types), lambda: check(edges, EDGES).where(F.col("edge_type").isin(*edge_types)))
        c = kept(spark, (*key, "concepts"), lambda: check(concepts, CONCEPTS))
        roots = remembered(spark, (*key, "roots", edge_types), lambda: c.join(e.select(F.col("child").alias("concept_id")).distinct(), "concept_id", "left_anti").limit(2).collect())
        if len(roots) != 1:
            raise OntologyError("no root: every concept has a parent" if not roots else "more than one root, or a concept without a parent")
        if validate:
            _peel(c, e)
        return cls(c, e, roots[0]["concept_id"], key)


def _peel(concepts: DataFrame, edges: DataFrame) -> None:
    """Takes away concepts without parents, round by round; what never goes lies on or below a cycle."""
    left = edges
    while True:
        tops = left.select(F.col("parent").alias("p")).distinct().join(left.select(F.col("child").alias("p")).distinct(), "p", "left_anti")
        rest = cut(left.join(tops.withColumnRenamed("p", "parent"), "parent", "left_anti"))
        if rest.isEmpty():
            return
        if tops.isEmpty():
            raise OntologyError("the edges have a cycle")
        left = rest


def path_addresses(o: Ontology, max_paths: int | None = 50_000_000) -> DataFrame:
    """concept_id, addr: child ordinals along every path from the root (the root's own address is empty).

    Where concepts with children are few, the driver walks down through those, and all others get their parents' addresses by
    one join; else it is one join for each level.
    """
    spark = o.edges.sparkSession
    root = [(o.root, [])], "concept_id long, addr array<int>"

    def make() -> DataFrame:
        inner = descended(o, max_paths)
        if inner is None:
            return by_levels()
        below = o.edges.select("parent", F.col("child").alias("concept_id"), "ordinal").repartition("concept_id").join(F.broadcast(inner), "parent")
        return spark.createDataFrame(*root).unionByName(below.select("concept_id", F.array_append("addr", F.col("ordinal")).alias("addr")))

    def by_levels() -> DataFrame:
        level = spark.createDataFrame(*root)
        levels, total = [level], 1
        step = o.edges.select("parent", "child", "ordinal")
        while True:
            level = cut(level.join(step, F.col("concept_id") == F.col("parent")).select(F.col("child").alias("concept_id"), F.array_append("addr", F.col("ordinal")).alias("addr")))
            n = level.count()
            if not n:
                break
            total += n
            if max_paths is not None and total > max_paths:
                raise too_many(max_paths)
            levels.append(level)
        out = levels[0]
        for x in levels[1:]:
            out = out.union(x)
        return out

    return kept(spark, (*o.key, "addresses"), make)


def too_many(max_paths: int) -> OntologyError:
    return OntologyError(f"more than {max_paths} paths; use the ancestor closure instead")


def descended(o: Ontology, max_paths: int | None) -> DataFrame | None:
    """parent, addr: every address of each concept that has children; None where they are too many for the driver."""
    fans = o.edges.groupBy("parent").agg(F.count(F.lit(1)).alias("n")).limit(INNER_EDGES + 1).toArrow()
    if fans.num_rows > INNER_EDGES:
        return None
    inner = o.edges.join(o.edges.select(F.col("parent").alias("child")).distinct(), "child", "left_semi").select("parent", "child", "ordinal").limit(INNER_EDGES + 1).toArrow()
    if inner.num_rows > INNER_EDGES:
        return None
    fan = dict(zip(fans.column("parent").to_pylist(), fans.column("n").to_pylist()))
    below: dict[int, list[tuple[int, int]]] = {}
    for p, c, i in zip(*(inner.column(x).to_pylist() for x in ("parent", "child", "ordinal"))):
        below.setdefault(p, []).append((c, i))
    level: list[tuple[int, tuple]] = [(o.root, ())]
    found, total, held = [], 1, 0
    while level:
        total, held = total + sum(fan.get(c, 0) for c, _ in level), held + sum(len(a) + 1 for _, a in level)
        if max_paths is not None and total > max_paths:
            raise too_many(max_paths)
        if held > INNER_PAIRS:
            return None
        found += level
        level = [(x, (*a, i)) for c, a in level for x, i in below.get(c, ())]
    return o.edges.sparkSession.createDataFrame(pa.table({"parent": pa.array([c for c, _ in found], pa.int64()), "addr": pa.array([a for _, a in found], pa.list_(pa.int32()))}))


def address_lists(o: Ontology) -> DataFrame:
    """concept_id, addrs: all addresses of each concept as one list."""
    return kept(o.edges.sparkSession, (*o.key, "address lists"), lambda: path_addresses(o).groupBy("concept_id").agg(F.collect_list("addr").alias("addrs")))


def concept_depth(o: Ontology, how: str = "min") -> DataFrame:
    """concept_id, depth: the shortest (or longest) path from the root."""
    pick = {"min": F.min, "max": F.max}[how]
    return path_addresses(o).groupBy("concept_id").agg(pick(F.size("addr")).alias("depth"))


def ancestor_closure(o: Ontology) -> DataFrame:
    """concept_id, ancestor_id, up: fewest hops to each ancestor, itself at 0.

    Where concepts with children are few, the driver climbs from those, and all concepts get their parents' ancestors by one
    join; else it is one join for each level, of pairs not met before.
    """

    def make() -> DataFrame:
        above = climbed(o)
        if above is None:
            return by_levels()
        near = o.edges.select(F.col("child").alias("concept_id"), "parent").distinct().repartition("concept_id").join(o.concepts.select("concept_id"), "concept_id", "left_semi")
        far = near.join(F.broadcast(above), "parent").where("concept_id <> ancestor_id").groupBy("concept_id", "ancestor_id").agg((F.min("up") + 1).alias("up"))
        return o.concepts.select("concept_id", F.col("concept_id").alias("ancestor_id"), F.lit(0).alias("up")).unionByName(far)

    def by_levels() -> DataFrame:
        level = o.concepts.select("concept_id", F.col("concept_id").alias("ancestor_id"))
        met, up = level.withColumn("up", F.lit(0)), 0
        step = o.edges.select(F.col("child").alias("ancestor_id"), F.col("parent").alias("next"))
        while True:
            up += 1
            found = level.join(step, "ancestor_id").select("concept_id", F.col("next").alias("ancestor_id")).distinct()
            level = cut(found.join(met.select("concept_id", "ancestor_id"), ["concept_id", "ancestor_id"], "left_anti"))
            if level.isEmpty():
                return met
            met = met.unionByName(level.withColumn("up", F.lit(up)))

    return kept(o.edges.sparkSession, (*o.key, "closure"), make)


def ancestor_lists(o: Ontology) -> DataFrame:
    """concept_id, lifts: each concept's ancestors (ancestor_id, up) as one list, so that a search reads the closure without a shuffle."""
    return kept(o.edges.sparkSession, (*o.key, "lists"), lambda: ancestor_closure(o).groupBy("concept_id").agg(F.collect_list(F.struct("ancestor_id", "up")).alias("lifts")))


def climbed(o: Ontology) -> DataFrame | None:
    """parent, ancestor_id, up of each concept that has children, itself at 0; None where they are too many for the driver."""
    parents = o.edges.select("parent").distinct()
    marked = parents.join(o.edges.select(F.col("child").alias("parent"), F.col("parent").alias("over")), "parent", "left")
    edges = marked.limit(INNER_EDGES + 1).toArrow()
    if edges.num_rows > INNER_EDGES:
        return None
    over: dict[int, list[int]] = {}
    for c, p in zip(edges.column("parent").to_pylist(), edges.column("over").to_pylist()):
        over.setdefault(c, [])
        if p is not None:
            over[c].append(p)
    found: list[tuple[int, int, int]] = []
    for c in over:
        met, level, up = {c}, [c], 0
        while level:
            found.extend((c, a, up) for a in level)
            level, up = list({p for a in level for p in over[a]} - met), up + 1
            met.update(level)
        if len(found) > INNER_PAIRS:
            return None
    columns = np.array(found, np.int64).reshape(-1, 3).T
    return o.edges.sparkSession.createDataFrame(pa.table({"parent": columns[0], "ancestor_id": columns[1], "up": columns[2].astype(np.int32)}))


def concept_at(addresses: DataFrame, addr: DataFrame) -> DataFrame:
    """addr, concept_id of each address asked for (addr)."""
    return addr.join(addresses, "addr").select("addr", "concept_id")
