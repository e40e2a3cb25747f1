"""What larger tables showed: results stored one by one, rows counted from the tables, counts beyond a long."""

import gc
import weakref

from pyspark.sql import functions as F

from polymap import queries
from polymap.operators import methods
from polymap.plans.algebra import target
from polymap.plans.explain import explain
from polymap.sources.catalog import Catalog
from polymap.sources.schemas import PERSON, person_catalog, person_mappings


class Frame:
    def __init__(self, session):
        self.sparkSession = session


def test_branches_are_let_go_when_they_are_stored(spark, monkeypatch):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    branches = [(Frame(spark), k) for k in range(5)]
    alive, seen = [weakref.ref(f) for f, _ in branches], []

    def store(frame):
        gc.collect()
        seen.append((sum(r() is not None for r in alive), spark.conf.get("spark.sql.autoBroadcastJoinThreshold")))
        return "stored"

    monkeypatch.setattr(methods, "durable", store)
    methods._store_each(branches)
    assert branches == [("stored", k) for k in range(5)]
    assert [n for n, _ in seen] == [5, 4, 3, 2, 1] and {t for _, t in seen} == {"-1"}
    assert spark.conf.get("spark.sql.autoBroadcastJoinThreshold") == before


def test_groups_and_explain_count_the_rows_of_the_tables(spark):
    reads = target().scan("Person").where("phone", "=", "123").select("addr")
    frames = person_catalog(spark).frames
    lines = explain(reads, PERSON, person_mappings(), "rows", person_catalog(spark)).splitlines()
    assert len(lines) >= 2 and all(" rows" in line for line in lines)
    more = Catalog(spark, frames={n: f.union(f) for n, f in frames.items()})
    doubled = explain(reads, PERSON, person_mappings(), "rows", more).splitlines()
    count = lambda text: int(text.split(", ")[-1].split()[0])
    assert [count(b) for b in doubled] == [2 * count(a) for a in lines] and sum(map(count, lines)) > 0


def test_groups_of_workloads_read_their_tables(spark):
    found = queries.registered()[0]["groups_w1"](spark, "/root/testdata/sf0.001")
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "n_rows" in found.columns and "parquet" in plan
    kept = queries.registered()[0]["entropy_by_operator"](spark, "/root/testdata/sf0.001")
    assert "expected_rows" in kept.columns and all(r["expected_rows"] >= 0 for r in kept.collect())


def test_a_count_may_be_longer_than_a_long(spark):
    query, rows = target(), 1 << 22
    for alias in "abc":
        query = query.scan("Person", alias).where(f"{alias}.phone", "=", "1")
    frames = {n: spark.range(rows).select(*(F.lit("1").alias(c) for c in f.columns)) for n, f in person_catalog(spark).frames.items()}
    answer = methods.evaluate(query.count(), PERSON, person_mappings(), Catalog(spark, frames=frames), counts="wide")
    found = queries.narrowed(answer.rounded())
    assert {int(r["value"]) for r in found.collect()} == {rows**3} and dict(found.dtypes)["value"] == "decimal(38,0)"
    few = queries.narrowed(spark.createDataFrame([(2,)], "n long").select(F.col("n").cast("decimal(38,0)").alias("value")))
    assert dict(few.dtypes)["value"] == "bigint"
