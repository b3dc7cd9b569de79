"""Fixed schemas, checked on entry."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T


def _s(*fields: tuple[str, T.DataType]) -> T.StructType:
    return T.StructType([T.StructField(n, t) for n, t in fields])


L, I, S = T.LongType(), T.IntegerType(), T.StringType()
CONCEPTS = _s(("concept_id", L), ("name", S), ("kind", S))
EDGES = _s(("parent", L), ("child", L), ("ordinal", I), ("edge_type", S))
ADDRESSES = _s(("concept_id", L), ("addr", T.ArrayType(I)))
CLOSURE = _s(("concept_id", L), ("ancestor_id", L), ("up", I))
POSTINGS = _s(("doc_id", L), ("concept_id", L))
QUERIES = _s(("query_id", L), ("concept_id", L))


def check(df: DataFrame, schema: T.StructType) -> DataFrame:
    """df with the schema's columns alone; raises if one is missing or of another type."""
    types = dict(df.dtypes)
    for f in schema:
        if types.get(f.name) != f.dataType.simpleString():
            raise ValueError(f"column {f.name}: {f.dataType.simpleString()} expected, {types.get(f.name)} found")
    return df.select(*schema.names)
