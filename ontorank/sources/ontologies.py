"""Ontologies derived from the given tables, and the small worked ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ontorank.operators.ontology import Ontology
from ontorank.session import kept
from ontorank.sources.tables import table

#: Tokens of texts: runs of these letters, four at least.
TOKEN_SPLIT, TOKEN_LEAST = r"[^a-zà-ÿ]+", 4


def concept_id(name: Column) -> Column:
    """A number from the name alone, the same in any engine: the first 60 bits of its MD5."""
    return F.conv(F.substring(F.md5(name.cast("binary")), 1, 15), 16, 10).cast("long")


def from_names(pairs: DataFrame, key: tuple, validate: bool = False) -> Ontology:
    """pairs: parent and child by name. Children are numbered by name within their parent."""
    order = Window.partitionBy("parent").orderBy("child")

    def named() -> DataFrame:
        p = pairs.select("parent", "child").distinct().select("parent", "child", F.row_number().over(order).alias("ordinal"))
        return p.select("ordinal", F.col("parent").alias("over"), F.col("child").alias("name"), concept_id(F.col("parent")).alias("parent"), concept_id(F.col("child")).alias("child"))

    p = kept(pairs.sparkSession, (*key, "named"), named)
    names = p.select(F.col("parent").alias("concept_id"), F.col("over").alias("name")).union(p.select("child", "name")).distinct()
    concepts = names.select("concept_id", "name", F.split_part("name", F.lit(":"), F.lit(1)).alias("kind"))
    edges = p.select("parent", "child", "ordinal", F.lit("is_a").alias("edge_type"))
    return Ontology.from_edges(concepts, edges, key, validate=validate)


def _edges(df: DataFrame, *pairs: tuple[Column, Column]) -> DataFrame:
    """parent, child of each row; from_names takes them once."""
    return df.select(F.explode(F.array(*(F.struct(a.alias("parent"), b.alias("child")) for a, b in pairs))).alias("e")).select("e.*")


def _n(kind: str, *parts: str | Column) -> Column:
    return F.concat(F.lit(kind + ":"), F.concat_ws("|", *(F.col(p).cast("string") if isinstance(p, str) else p for p in parts)))


def catalog(spark: SparkSession, sf_dir: str) -> Ontology:
    """CATALOG, from part: facets of brand, type, size and name words, their combinations, and parts below them."""
    part = table(spark, sf_dir, "part").select("p_partkey", F.col("p_brand").alias("b"), F.col("p_type").alias("t"), F.col("p_size").alias("s"), F.floor((F.col("p_size") - 1) / 5).cast("int").alias("band"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("a"), F.split_part("p_name", F.lit(" "), F.lit(2)).alias("n"))
    root, head = F.lit("root:"), lambda x: F.lit(f"head:{x}")
    brand, kind, band, adj, noun = _n("brand", "b"), _n("type", "t"), _n("band", "band"), _n("adj", "a"), _n("noun", "n")
    bt, tb, size, an, ts, leaf = _n("bt", "b", "t"), _n("tb", "t", "band"), _n("size", "s"), _n("an", "a", "n"), _n("ts", "t", "s"), _n("part", "p_partkey")
    pairs = [(root, head(x)) for x in ("brand", "type", "band", "adj", "noun")] + [(head("brand"), brand), (head("type"), kind), (head("band"), band), (head("adj"), adj), (head("noun"), noun)]
    pairs += [(brand, bt), (kind, bt), (kind, tb), (band, tb), (band, size), (adj, an), (noun, an), (tb, ts), (size, ts)]
    # parts have the same facets again and again: edges between these are made once for each different set
    facets = _edges(part.drop("p_partkey").distinct(), *pairs)
    return from_names(facets.union(_edges(part, (bt, leaf), (ts, leaf), (an, leaf))), (sf_dir, "catalog"))


def place(spark: SparkSession, sf_dir: str) -> Ontology:
    """PLACE, a tree: region, nation, customers and suppliers."""
    r, n = table(spark, sf_dir, "region"), table(spark, sf_dir, "nation")
    c, s = table(spark, sf_dir, "customer"), table(spark, sf_dir, "supplier")
    pairs = r.select(F.lit("root:").alias("parent"), _n("region", "r_regionkey").alias("child"))
    pairs = pairs.union(n.select(_n("region", "n_regionkey"), _n("nation", "n_nationkey")))
    pairs = pairs.union(c.select(_n("nation", "c_nationkey"), _n("customer", "c_custkey"))).union(s.select(_n("nation", "s_nationkey"), _n("supplier", "s_suppkey")))
    return from_names(pairs, (sf_dir, "place"))


def activity(spark: SparkSession, sf_dir: str) -> Ontology:
    """ACTIVITY, from events: event type and value k, k in bands of ten."""
    e = table(spark, sf_dir, "events").select("event_type", F.get_json_object("props", "$.k").cast("int").alias("k")).where(F.col("k").isNotNull()).distinct().withColumn("kb", F.floor(F.col("k") / 10).cast("int"))
    root = F.lit("root:")
    pairs = [(root, F.lit("head:type")), (root, F.lit("head:k")), (F.lit("head:type"), _n("et", "event_type")), (F.lit("head:k"), _n("kband", "kb")), (_n("kband", "kb"), _n("k", "k")), (_n("et", "event_type"), _n("act", "event_type", "k")), (_n("k", "k"), _n("act", "event_type", "k"))]
    return from_names(_edges(e, *pairs), (sf_dir, "activity"))


def tokens(df: DataFrame, text: str, *keep: str) -> DataFrame:
    """keep, token: different tokens of each text."""
    return df.select(*keep, F.explode(F.split(F.lower(F.coalesce(F.col(text), F.lit(""))), TOKEN_SPLIT)).alias("token")).where(F.char_length("token") >= TOKEN_LEAST).distinct()


def affix(spark: SparkSession, sf_dir: str) -> Ontology:
    """AFFIX, from the words of documents: each under its longest prefix and its longest suffix that are words, else under three-letter stems."""
    words = tokens(table(spark, sf_dir, "documents"), "text").select("token").distinct()
    n = F.char_length("token")
    shorter = F.sequence(F.lit(TOKEN_LEAST), n - 1)
    have = F.when(n > TOKEN_LEAST, shorter).otherwise(F.array().cast("array<int>"))
    cuts = words.select("token", F.explode(have).alias("k"))
    longest = []
    for side, piece in (("p", F.substring("token", F.lit(1), F.col("k"))), ("s", F.substring("token", F.char_length("token") - F.col("k") + 1, F.col("k")))):
        found = cuts.select("token", "k", piece.alias("piece")).join(words.withColumnRenamed("token", "piece"), "piece", "left_semi").groupBy("token").agg(F.max("k").alias("k"))
        over = words.join(found, "token", "left").select("token", (F.concat(F.lit("w:"), F.substring("token", F.lit(1), F.col("k"))) if side == "p" else F.concat(F.lit("w:"), F.substring("token", F.char_length("token") - F.col("k") + 1, F.col("k")))).alias("parent"))
        stem = F.concat(F.lit(f"{side}3:"), F.left("token", F.lit(3)) if side == "p" else F.right("token", F.lit(3)))
        longest.append(over.select(F.coalesce("parent", stem).alias("parent"), F.concat(F.lit("w:"), "token").alias("child")))
    pairs = longest[0].union(longest[1])
    for side, take in (("p", F.left), ("s", F.right)):
        stems = pairs.where(F.col("parent").startswith(f"{side}3:")).select(F.split_part("parent", F.lit(":"), F.lit(2)).alias("x")).distinct()
        e = [(F.concat(F.lit(f"{side}{k}:"), take("x", F.lit(k))), F.concat(F.lit(f"{side}{k + 1}:"), take("x", F.lit(k + 1)))) for k in (1, 2)]
        pairs = pairs.union(_edges(stems, (F.lit("root:"), F.concat(F.lit(f"{side}1:"), take("x", F.lit(1)))), *e))
    return from_names(pairs, (sf_dir, "affix"))


# The worked example, rebuilt from its printed addresses (children in order), and a graph where a node is
# reached downward before upward.
FIGURE = {"A": "BCD", "B": "E", "E": "G", "G": "IJ", "D": "F", "F": "JH", "I": "MN", "J": "OP", "H": "KL", "O": "R", "P": "S", "R": "U", "S": "V", "K": "T"}
PHASE = {"r": ["z", "y1"], "y1": ["y2"], "y2": ["y3"], "y3": ["y"], "y": ["x", "o"], "z": ["x", "w"], "x": ["a2"], "a2": ["a1"], "a1": ["o"], "o": ["t1"], "t1": ["t2"], "t2": ["t3"], "t3": ["t4"], "t4": ["t5"], "t5": ["t6"]}
SIX = {1: "FRTV", 2: "ILU", 3: "GH", 4: "KM", 5: "OPS", 6: "C"}


def from_children(spark: SparkSession, children: dict[str, object], key: tuple, validate: bool = True) -> Ontology:
    """A small ontology whose concepts are numbered by name."""
    names = sorted({*children, *(c for cs in children.values() for c in cs)})
    number = {x: i + 1 for i, x in enumerate(names)}
    concepts = spark.createDataFrame([(number[x], x, "node") for x in names], "concept_id long, name string, kind string")
    edges = spark.createDataFrame([(number[p], number[c], i + 1, "is_a") for p, cs in children.items() for i, c in enumerate(cs)], "parent long, child long, ordinal int, edge_type string")
    return Ontology.from_edges(concepts, edges, key, validate=validate)


def figure(spark: SparkSession) -> Ontology:
    return from_children(spark, FIGURE, ("figure",))


def phase(spark: SparkSession) -> Ontology:
    return from_children(spark, PHASE, ("phase",))


def figure_id(letter: str, children: dict = FIGURE) -> int:
    return sorted({*children, *(c for cs in children.values() for c in cs)}).index(letter) + 1
