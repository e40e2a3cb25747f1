"""How many rows of the source relations each group of mappings reads: one pass over each relation for all groups."""

from __future__ import annotations

from collections import defaultdict
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.algebra import Query
from ..plans.rewrite import owner
from ..sources.catalog import Catalog
from ..sources.model import Mapping
from .compile import predicate

#: alias, relation, tests on its columns (column, op, value), columns that are read
Read = tuple[str, str, tuple[tuple, ...], tuple[str, ...]]


def reads_of(query: Query, mapping: Mapping, aliases: dict[str, list[str]] | None = None) -> list[Read]:
    """What a mapping reads: for each alias and relation the selections and the columns of its named attributes."""
    found: dict[tuple[str, str], tuple[dict, dict]] = defaultdict(lambda: ({}, {}))
    for alias, attributes in (query.attributes() if aliases is None else aliases).items():
        for a in attributes:
            if a in mapping.partner:
                column = mapping.partner[a]
                tests, columns = found[alias, owner(column)]
                columns[column.split(".")[1]] = None
                tests |= {(column.split(".")[1], s.op, tuple(s.value) if isinstance(s.value, list) else s.value): None for s in query.selects if (s.alias, s.attribute) == (alias, a)}
    return [(alias, relation, tuple(tests), tuple(columns)) for (alias, relation), (tests, columns) in sorted(found.items())]


def counted(catalog: Catalog, reads: dict[int, list[Read]]) -> DataFrame:
    """(number, alias, relation, n_rows) of the reads of each number: rows that pass the tests and have all the columns."""
    asked: dict[str, dict[tuple, list[tuple[int, str]]]] = defaultdict(lambda: defaultdict(list))
    for number, every in reads.items():
        for alias, relation, tests, columns in every:
            asked[relation][tests, columns].append((number, alias))
    parts = [catalog.spark.createDataFrame([], "number int, alias string, relation string, n_rows long")]
    for relation, counts in asked.items():
        frame = catalog.frame(relation)
        kinds = {f.name: f.dataType for f in frame.schema.fields}

        def kept(tests: tuple, columns: tuple, kinds=kinds) -> Column:
            return reduce(Column.__and__, [*(F.col(c).isNotNull() for c in columns), *(predicate(F.col(c), kinds[c], op, v) for c, op, v in tests)])

        whole = frame.agg(*(F.count_if(kept(*key)).alias(f"n{k}") for k, key in enumerate(counts)))
        rows = [F.struct(F.lit(number).alias("number"), F.lit(alias).alias("alias"), F.lit(relation).alias("relation"), F.col(f"n{k}").alias("n_rows")) for k, users in enumerate(counts.values()) for number, alias in users]
        parts.append(whole.select(F.inline(F.array(*rows))))
    return reduce(DataFrame.unionByName, parts)
