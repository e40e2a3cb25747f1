"""Matcher, nested schemas, SQL, joins and groups against plain Python, with nulls, ties and empty tables."""

import datetime
import random

import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

from polymap.operators.grouping import grouped
from polymap.operators.joins import as_of, overlap_join, range_join, salted_join
from polymap.plans.algebra import JoinOn, Select, target
from polymap.plans.sql import parse, parse_set
from polymap.plans.workloads import w3
from polymap.side_queries import W3_SQL
from polymap.sources.catalog import RELATIONS, Catalog
from polymap.sources.matcher import matched, score_pairs, source_attributes, target_attributes, value_overlap
from polymap.sources.model import best_mappings, check
from polymap.sources.nested import flatten, flatten_schema, from_xml, nest, to_xml
from polymap.sources.schemas import PERSON, SCHEMAS, person_catalog, person_mappings

SF = "/root/testdata/sf0.001"


def test_matcher_feeds_the_ranking(spark):
    pairs = score_pairs(spark, source_attributes(Catalog(spark, SF), RELATIONS), target_attributes(SCHEMAS["A"]))
    schema = matched(SCHEMAS["A"], pairs)
    assert "orders.o_orderkey" in dict(schema.candidates["PO.order_num"])
    mappings = best_mappings(schema, 10)
    check(mappings)
    assert len(mappings) == 10


def test_value_overlap_against_sets(spark):
    frames = {"r": spark.createDataFrame([(i, i * 2) for i in range(1000)], "a int, b int"), "e": spark.createDataFrame([], "a int")}
    found = {(r["a"], r["b"]): r["overlap"] for r in value_overlap(Catalog(spark, frames=frames), [("r.a", "r.b"), ("r.a", "e.a"), ("r.a", "r.a")]).collect()}
    assert found["r.a", "r.b"] == pytest.approx(500 / 1500, abs=0.05)
    assert found["r.a", "e.a"] == 0 and found["r.a", "r.a"] == pytest.approx(1, abs=0.05)


def test_nested_there_and_back(spark):
    kind = T.StructType.fromDDL("id int, who struct<name string, age int>, lines array<struct<n int, tags array<string>>>")
    df = spark.createDataFrame([(1, ("a", 3), [(7, ["x", "y"]), (8, [])]), (2, None, None)], kind)
    parts = flatten(df, "T", "id")
    assert [tuple(r) for r in parts["T"].orderBy("id").collect()] == [(1, "a", 3), (2, None, None)]
    assert [tuple(r) for r in parts["T_lines"].orderBy("position").collect()] == [(1, 0, 7), (1, 1, 8)]
    assert [tuple(r) for r in parts["T_lines_tags"].orderBy("value").collect()] == [(0, 0, "x"), (0, 1, "y")]
    assert {k: v.fieldNames() for k, v in flatten_schema("T", kind, "id").items()} == {k: v.columns for k, v in parts.items()}
    back = nest(parts["T"], parts["T_lines"], "id", "T_id", "lines", ["position"])
    assert [len(r["lines"]) for r in back.orderBy("id").collect()] == [2, 0]
    flat = parts["T"]
    assert sorted(map(str, from_xml(to_xml(flat), flat.schema).collect())) == sorted(map(str, flat.collect()))


def test_sql_gives_the_built_query():
    built, parsed = w3(), parse(W3_SQL, SCHEMAS["A"])
    assert set(parsed.selects) == set(built.selects) and parsed.projection == built.projection
    assert set(parsed.joins) == set(built.joins) and dict(parsed.aliases) == dict(built.aliases)
    q = parse("select count(*) from PO p where p.state is not null and amount between 1 and 2.5 and company like 'it''s%';", SCHEMAS["A"])
    assert q.selects == (Select("p", "PO.state", "notnull"), Select("p", "PO.amount", "between", (1, 2.5)), Select("p", "PO.company", "like", "it's%"))
    assert q.aggregate.kind == "count" and q.aggregate.column is None
    assert parse_set("SELECT area FROM PO UNION SELECT area FROM PO", SCHEMAS["A"])[0] == "union"
    assert JoinOn("PO", "PO.order_num", "Item", "Item.order_num") in parse("SELECT * FROM PO JOIN Item ON PO.order_num = Item.order_num", SCHEMAS["A"]).joins


@pytest.mark.parametrize("text", ["SELECT", "SELECT * FROM Nope", "SELECT order_num FROM PO, Item", "SELECT area FROM PO WHERE area ~ 1", "SELECT area FROM PO extra junk", "SELECT area FROM PO WHERE area = ", "SELECT area FROM PO UNION SELECT area FROM PO EXCEPT SELECT area FROM PO"])
def test_sql_refuses(text):
    with pytest.raises(ValueError):
        parse_set(text, SCHEMAS["A"])


def test_as_of_against_brute_force(spark):
    rng, day = random.Random(3), datetime.datetime(2024, 1, 1)
    time = lambda: day + datetime.timedelta(hours=rng.randrange(24 * 9))
    left = [(i, rng.choice([1, 1, 1, 2, None]), rng.choice([time(), time(), None])) for i in range(200)]
    right = [(rng.choice([1, 1, 2, 3, None]), time(), rng.randrange(5)) for _ in range(60)]
    a, b = spark.createDataFrame(left, "id int, k int, t timestamp"), spark.createDataFrame(right, "k int, rt timestamp, v int")
    found = {r["id"]: (r["rt"], r["v"]) for r in as_of(a, b, ["k"], "t", "rt", ["rt", "v"]).collect()}
    for i, k, t in left:
        before = [(rt, v) for rk, rt, v in right if k is not None and rk == k and t is not None and rt <= t]
        assert found[i] == (max(before) if before else (None, None))
    assert as_of(a, b.limit(0), ["k"], "t", "rt", ["v"]).where("v IS NULL").count() == 200
    assert as_of(a.limit(0), b, ["k"], "t", "rt", ["v"]).count() == 0


def test_range_and_overlap_against_brute_force(spark):
    rng = random.Random(5)
    a = [(i, x := rng.choice([rng.uniform(-50, 50), float(rng.randrange(8))]), x + rng.choice([0.0, 0.25, 1.0, 4.0, 64.0, -1.0])) for i in range(80)]
    b = [(i, x := rng.choice([rng.uniform(-50, 50), float(rng.randrange(8))]), x + rng.choice([0.0, 2.0, 8.0, -1.0])) for i in range(80)] + [(99, None, 1.0)]
    A, B = spark.createDataFrame(a, "a int, al double, ah double"), spark.createDataFrame(b, "b int, bl double, bh double")
    inside = sorted((r["a"], r["b"]) for r in range_join(B.drop("bh"), A, "bl", "al", "ah").collect())
    assert inside == sorted((i, j) for i, lo, hi in a for j, p, _ in b if p is not None and lo <= p <= hi)
    both = sorted((r["a"], r["b"]) for r in overlap_join(A, B, "al", "ah", "bl", "bh").collect())
    assert both == sorted((i, j) for i, lo, hi in a for j, p, q in b if p is not None and lo <= hi and p <= q and lo <= q and p <= hi)
    assert range_join(B.drop("bh"), A.limit(0), "bl", "al", "ah").count() == 0


@pytest.mark.parametrize("how", ["inner", "left", "left_semi", "left_anti"])
def test_salted_join_equals_the_plain_join(spark, how):
    large = spark.range(2000).select("id", F.when(F.col("id") % 3 == 0, 1).when(F.col("id") % 50 == 1, None).otherwise(F.col("id") % 40).cast("int").alias("k"))
    small = spark.createDataFrame([(1, "x"), (1, "y"), (2, "z"), (None, "n")], "k int, v string")
    rows = lambda df: sorted(map(str, df.select(sorted(df.columns)).collect()))
    assert rows(salted_join(large, small, ["k"], how=how)) == rows(large.join(small, ["k"], how))


def test_groups_of_the_worked_example(spark):
    answer = grouped(target().scan("Person"), PERSON, person_mappings(), person_catalog(spark), ["Person.addr"])
    assert {(r["addr"], r["value"]): float(r["probability"]) for r in answer.df.collect()} == {("aaa", 2): 0.5, ("bbb", 1): 0.5, ("hk", 2): 0.5, ("aaa", 1): 0.5}
    none = target().scan("Person").where("phone", "=", "000")
    assert grouped(none, PERSON, person_mappings(), person_catalog(spark), ["Person.addr"]).df.count() == 0
    rolled = grouped(none, PERSON, person_mappings(), person_catalog(spark), ["Person.addr"], form="rollup").df.collect()
    assert [(r["addr"], r["grouping_id"], r["value"], float(r["probability"])) for r in rolled] == [(None, 1, 0, 1.0)]


def test_global_plan_has_the_fewest_operators():
    from polymap.experiments import counted
    from polymap.plans.global_plan import search
    from polymap.plans.rewrite import reps_of, rewrite
    from polymap.plans.workloads import WORKLOADS
    from polymap.sources.schemas import mapping_set

    for make, name in WORKLOADS.values():
        mappings = mapping_set(name, 100)
        sources = [sq for sq in {rewrite(make(), SCHEMAS[name], m): None for m in mappings} if not sq.open]
        reps = reps_of(make(), SCHEMAS[name], mappings)
        assert search(sources, 1.0).operators <= counted(make(), SCHEMAS[name], reps, "sef") <= counted(make(), SCHEMAS[name], reps, "random", 5) + 1
