"""Programs inside each mapping, streams, explain and SQL functions, against worked examples and plain computations."""

import datetime as dt
from collections import defaultdict
from decimal import Decimal

import pytest
from pyspark.sql import functions as F

from polymap.functions.sql_functions import register
from polymap.operators.methods import evaluate
from polymap.operators.worlds import read, worlds
from polymap.plans.algebra import target
from polymap.plans.explain import explain
from polymap.sources.catalog import Catalog
from polymap.sources.model import Mapping
from polymap.sources.schemas import PERSON, SCHEMAS, mapping_set, person_catalog, person_mappings
from polymap.streaming.answers import StreamQuery, replay


def test_a_program_gives_what_the_methods_give(spark):
    catalog = person_catalog(spark)
    query = target().scan("Person").where("addr", "=", "aaa").select("phone")
    ours = worlds(lambda f: f["p"].where("addr = 'aaa'").select("phone"), read(p=("Person", "phone addr")), PERSON, person_mappings(), catalog)
    rows = lambda a: {r["phone"]: r["probability"] for r in a.df.collect()}
    assert rows(ours) == rows(evaluate(query, PERSON, person_mappings(), catalog)) == {"123": Decimal("0.5"), "456": Decimal("0.8"), "789": Decimal("0.2")}
    assert {r["phone"]: r["mapping_ids"] for r in ours.lineage().collect()}["789"] == [4]


def test_programs_are_refused_or_empty_as_stated(spark):
    catalog, ms = person_catalog(spark), person_mappings()
    with pytest.raises(ValueError, match="no mapping"):
        worlds(lambda f: f["p"], read(p=("Person", "missing")), PERSON, ms, catalog)
    turns = iter(("x", "y"))
    with pytest.raises(ValueError, match="in another"):
        worlds(lambda f: f["p"].select(F.col("addr").alias(next(turns))), read(p=("Person", "addr")), PERSON, ms, catalog)
    assert worlds(lambda f: f["p"].where("false"), read(p=("Person", "addr")), PERSON, ms, catalog).df.count() == 0


def test_large_products_inside_a_cover_are_refused(spark):
    big = spark.range(3_000_000).selectExpr("id AS x", "id AS y")
    catalog = Catalog(spark, frames={"left": big.alias("l"), "right": big.alias("r")})
    mapping = Mapping(1, Decimal(1), {"Person.phone": "left.x", "Person.addr": "right.y"})
    with pytest.raises(ValueError, match="too large for a product"):
        worlds(lambda f: f["p"], read(p=("Person", "phone addr")), PERSON, [mapping], catalog)
    small = Catalog(spark, frames={"left": big.limit(3), "right": big.limit(2)})
    assert worlds(lambda f: f["p"], read(p=("Person", "phone addr")), PERSON, [mapping], small).df.count() == 6


DAY = dt.datetime(2024, 3, 1)
ROWS = [(1, DAY, 1, "error", 1.0, "click"), (2, DAY + dt.timedelta(hours=1), 1, "click", None, None), (1, DAY + dt.timedelta(days=9), 2, "view", 2.0, "error"), (3, None, 1, "error", 1.0, "x"), (None, DAY, None, "error", 1.0, "error"), (1, DAY, 1, "error", 1.0, "click")]
EVENTS = "event_id long, ts {kind}, user_id long, event_type string, value double, props string"
QUERY = target().scan("Event").where("kind", "in", ["error", "click"]).where("user_no", "<=", 2).select("user_no", "kind")


def by_hand(width_days):
    """Sum over all mappings of the mass of each window's distinct tuples."""
    out = defaultdict(Decimal)
    names = ["event_id", "ts", "user_id", "event_type", "value", "props"]
    for m in mapping_set("E", 100):
        if not {"Event.kind", "Event.user_no"} <= set(m.partner):
            continue
        found = set()
        for row in (dict(zip(names, r)) for r in ROWS):
            kind, user = row[m.partner["Event.kind"].split(".")[1]], row[m.partner["Event.user_no"].split(".")[1]]
            if row["ts"] and kind in ("error", "click") and user is not None and user <= 2:
                start = dt.datetime(1970, 1, 1) + dt.timedelta(days=(row["ts"] - dt.datetime(1970, 1, 1)).days // width_days * width_days)
                found.add((start, user, kind))
        for t in found:
            out[t] += m.probability
    return dict(out)


@pytest.mark.parametrize("kind", ["timestamp", "timestamp_ntz"])
def test_windows_of_a_stream_and_of_a_batch(spark, tmp_path, kind):
    events = spark.createDataFrame(ROWS, EVENTS.format(kind=kind))
    compiled = StreamQuery(QUERY, SCHEMAS["E"], mapping_set("E", 100), "events", "ts")
    events.write.parquet(f"{tmp_path}/events.parquet")
    rows = lambda df: {(r["window_start"], r["user_no"], r["kind"]): r["probability"] for r in df.collect()}
    windows = compiled.windows(events)
    assert rows(compiled.weighed(windows)) == by_hand(7)
    assert rows(replay(compiled, spark, f"{tmp_path}/events.parquet")) == by_hand(7)
    assert set(rows(compiled.weighed(windows, {m.id: Decimal(m.id == 1) for m in mapping_set("E", 100)})).values()) <= {Decimal(0), Decimal(1)}
    assert compiled.weighed(compiled.windows(events.limit(0))).count() == 0


def test_sessions_end_after_their_gap(spark):
    events = spark.createDataFrame(ROWS, EVENTS.format(kind="timestamp_ntz"))
    one = Mapping(1, Decimal(1), {"Event.kind": "events.event_type", "Event.user_no": "events.user_id"})
    compiled = StreamQuery(target().scan("Event").where("user_no", "<=", 2).select("user_no"), SCHEMAS["E"], [one], "events", "ts", gap="2 hours")
    found = {(r["window_start"], r["window_end"], r["user_no"]) for r in compiled.weighed(compiled.windows(events)).collect()}
    assert found == {(DAY, DAY + dt.timedelta(hours=3), 1), (DAY + dt.timedelta(days=9), DAY + dt.timedelta(days=9, hours=2), 2)}


def test_streams_refuse_what_they_cannot_do():
    ms = mapping_set("E", 100)
    for query, words in ((target().scan("Event", "a").scan("Event", "b").select("b.kind"), "one target relation"), (target().scan("Event").sum("amount"), "only aggregate"), (target().scan("Event"), "projects or counts")):
        with pytest.raises(ValueError, match=words):
            StreamQuery(query, SCHEMAS["E"], ms, "events", "ts")
    with pytest.raises(ValueError, match="needs more than"):
        StreamQuery(target().scan("PO").select("client_no"), SCHEMAS["A"], mapping_set("A", 100), "events", "ts")


def test_explain_tells_groups_states_and_plans(spark):
    query = target().scan("Person").where("addr", "=", "aaa").select("phone")
    groups = explain(query, PERSON, person_mappings(), "groups").splitlines()
    assert len(groups) == 3 and groups[0] == "group 0: mass 0.5, 2 mappings, customer.oaddr, customer.ophone"
    trace = explain(query, PERSON, person_mappings(), "trace")
    assert trace.startswith("root: 3 groups, mass 1.0") and "mass 0.5" in trace and trace.endswith("leaves")
    assert "operators when shared" in explain(query, PERSON, person_mappings(), "global")
    assert "Physical Plan" in explain(query, PERSON, person_mappings(), "spark", person_catalog(spark))
    with pytest.raises(ValueError, match="level is one of"):
        explain(query, PERSON, person_mappings(), "all")


def test_functions_in_sql(spark):
    register(spark)
    row = spark.sql("SELECT mass(5L, array(0.5, 0.3, 0.2)) AS m, overlap(array('a','b'), array('b','c')) AS o, entropy(array(2L, 2L, 0L)) AS e").first()
    assert (row["m"], round(row["o"], 6), row["e"]) == (Decimal("0.7"), 0.333333, 1.0)
    found = spark.sql("""SELECT * FROM best_mappings('{"T.a": [["s.x", 90], ["s.y", 80]], "T.b": [["s.x", 70]]}', 2)""").collect()
    assert {(r["mapping_id"], r["source"], r["target"]) for r in found} == {(1, "s.x", "T.b"), (1, "s.y", "T.a"), (2, "s.x", "T.a")}
    assert spark.sql("SELECT * FROM best_mappings(CAST(NULL AS STRING), 2)").count() == 0
