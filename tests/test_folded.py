"""Source queries without joins of a relation with itself, and results that are added up in one stored table."""

import os
from decimal import Decimal

import pytest
from pyspark.sql import functions as F

from polymap.operators import compile as source
from polymap.operators import methods
from polymap.plans.rewrite import rewrite
from polymap.plans.workloads import WORKLOADS
from polymap.sources.catalog import RELATIONS, Catalog
from polymap.sources.schemas import SCHEMAS, mapping_set

KEYS = ("o_orderkey", "l_orderkey", "o_custkey")


@pytest.fixture(scope="module")
def catalog(spark):
    """A few rows of each relation; client 7 has orders, item 1 is in lines, and some keys are null."""
    frames = {}
    for t in RELATIONS:
        few = spark.createDataFrame(spark.read.parquet(f"/root/testdata/sf0.001/{t}.parquet").limit(12).collect(), spark.read.parquet(f"/root/testdata/sf0.001/{t}.parquet").schema)
        first = few.columns[0]
        for c in few.columns:
            if c in KEYS:
                few = few.withColumn(c, F.when(F.col(first) % 5 != 3, F.col(c) % 4 if c.endswith("orderkey") else F.lit(7)))
            if c in ("l_partkey", "p_partkey"):
                few = few.withColumn(c, F.col(c) % 3)
        frames[t] = spark.createDataFrame(few.collect(), few.schema)
    return Catalog(spark, frames=frames)


@pytest.mark.parametrize("name", ["w3", "w4"])
def test_tuples_are_those_of_the_literal_joins(spark, catalog, name):
    make, schema = WORKLOADS[name]
    queries = {rewrite(make(), SCHEMAS[schema], m) for m in mapping_set(schema, 100)}
    sizes = []
    for sq in sorted(queries, key=repr):
        frames = source.fragment_frames(catalog, sq)
        links = source.links_of(sq)
        want = [{tuple(r) for r in source.join_all(frames, g, links).select(*(source.column_of(a, c) for _, a, c, _ in sq.outputs if (a, source.owner(c)) in g)).collect()} for g in source.components(sq.fragments(), links)]
        found = [[tuple(r) for r in source.tuples(sq, frames, g, links).collect()] for g in source.components(sq.fragments(), links)]
        assert all(len(set(f)) == len(f) for f in found) and [set(f) for f in found] == want
        sizes.append(min(map(len, found)))
    assert len(queries) > 5 and max(sizes) > 0


def test_a_relation_is_not_joined_with_itself(spark):
    make, schema = WORKLOADS["w4"]
    catalog = Catalog(spark, "/root/testdata/sf0.001")
    for sq in {rewrite(make(), SCHEMAS[schema], m) for m in mapping_set(schema, 100)}:
        assert "LeftSemi" not in source.evaluate(sq, catalog)._jdf.queryExecution().optimizedPlan().toString()


def test_the_disk_holds_one_result(spark, monkeypatch):
    monkeypatch.setattr(methods, "SIDE_BY_SIDE", 1)
    folder = lambda: {os.path.join(at, d) for at, ds, _ in os.walk(spark.sparkContext.getCheckpointDir().removeprefix("file:")) for d in ds if d.startswith("rdd-")}
    methods.durable(spark.range(1))
    before = folder()
    branches = [(spark.range(k, k + 4).select(F.when(F.col("id") < 6, F.col("id")).alias("a")).distinct(), Decimal(p)) for k, p in enumerate(("0.0000000001", "0.3", "0.2", "0.4999999999"))]
    found = methods._folded(branches)
    assert len(folder() - before) == 1
    want = {}
    for df, p in branches:
        for (a,) in df.collect():
            want[a] = want.get(a, 0) + p
    assert {r["a"]: r["probability"] for r in found.collect()} == want and None in want and dict(found.dtypes)["probability"] == source.MASS
