"""Nested target types to relations and back, and rows to XML and back.

A nested type is flattened by taking structs apart into prefixed columns and arrays into relations of their
own, which carry the key of their parent and a position.

Defined cases: null structs give null columns; null and empty arrays give no child rows (the parent stays);
a parent without children gets an empty array when nested again; repeated parents repeat.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

POSITION = "position"


def _columns(kind: T.StructType, path: tuple[str, ...] = ()) -> tuple[list[tuple[tuple[str, ...], T.DataType]], list[tuple[tuple[str, ...], T.ArrayType]]]:
    """Scalars and arrays of a struct, with their paths."""
    plain, repeated = [], []
    for f in kind:
        at = (*path, f.name)
        if isinstance(f.dataType, T.StructType):
            inner = _columns(f.dataType, at)
            plain += inner[0]
            repeated += inner[1]
        elif isinstance(f.dataType, T.ArrayType):
            repeated.append((at, f.dataType))
        else:
            plain.append((at, f.dataType))
    return plain, repeated


def flatten_schema(name: str, kind: T.StructType, key: str) -> dict[str, T.StructType]:
    """Relations of a nested type: the root's scalars, and a relation for each array."""
    plain, repeated = _columns(kind)
    out = {name: T.StructType([T.StructField("_".join(p), d) for p, d in plain])}
    for path, array in repeated:
        element = array.elementType if isinstance(array.elementType, T.StructType) else T.StructType([T.StructField("value", array.elementType)])
        child = T.StructType([T.StructField(f"{name}_{key}", kind[key].dataType), T.StructField(POSITION, T.IntegerType()), *element])
        out |= flatten_schema(f"{name}_{'_'.join(path)}", child, POSITION)
    return out


def flatten(df: DataFrame, name: str, key: str) -> dict[str, DataFrame]:
    """The same relations of data; each array is exploded in the task that reads its row, without a shuffle."""
    plain, repeated = _columns(df.schema)
    out = {name: df.select(*(F.col(".".join(f"`{x}`" for x in p)).alias("_".join(p)) for p, _ in plain))}
    for path, array in repeated:
        child = df.select(F.col(key).alias(f"{name}_{key}"), F.posexplode(".".join(f"`{x}`" for x in path)).alias(POSITION, "held"))
        fields = ["held.*"] if isinstance(array.elementType, T.StructType) else [F.col("held").alias("value")]
        out |= flatten(child.select(f"{name}_{key}", POSITION, *fields), f"{name}_{'_'.join(path)}", POSITION)
    return out


def nest(parent: DataFrame, child: DataFrame, parent_key: str, child_key: str, into: str, order: list[str] | None = None) -> DataFrame:
    """Parents with an array of their children's other columns, sorted; the children are gathered before the join.

    The array of a parent is one value, so this is for keys whose children fit one row.
    """
    fields = [*(order or []), *(c for c in child.columns if c != child_key and c not in (order or []))]
    gathered = child.groupBy(F.col(child_key).alias("nest_key")).agg(F.array_sort(F.collect_list(F.struct(*fields))).alias(into))
    joined = parent.join(gathered, parent[parent_key] == F.col("nest_key"), "left").drop("nest_key")
    return joined.withColumn(into, F.coalesce(into, F.array().cast(gathered.schema[into].dataType)))


def to_xml(df: DataFrame, root: str = "row") -> DataFrame:
    """One XML text for each row, as a matcher of XML schemas wants them."""
    return df.select(F.to_xml(F.struct(*df.columns), {"rowTag": root}).alias("xml"))


def from_xml(df: DataFrame, kind: T.StructType, root: str = "row") -> DataFrame:
    return df.select(F.from_xml("xml", kind, {"rowTag": root}).alias("r")).select("r.*")
