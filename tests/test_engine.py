"""Worked examples for every method, invariants of grouping, entropy, top-k bounds and strategies."""

from decimal import Decimal

import pytest

from polymap.functions.metrics import overlap
from polymap.operators.methods import USES, evaluate
from polymap.operators.topk import history
from polymap.plans.algebra import target
from polymap.plans.choose import entropy
from polymap.plans.rewrite import Rep, partition, reps_of, rewrite, signature_of
from polymap.plans.trace import Trace
from polymap.plans.workloads import WORKLOADS
from polymap.sources.catalog import Catalog
from polymap.sources.model import Mapping, TargetSchema, best_mappings, check
from polymap.sources.schemas import PERSON, SCHEMAS, mapping_set, person_catalog, person_mappings

METHODS = ["per_mapping", "distinct_source", "global_plan", "query_sharing", "operator_sharing", "mask"]
X0 = target().scan("Person").where("phone", "=", "123").select("addr")
X1 = target().scan("Person").where("addr", "=", "aaa").select("phone")
X2 = target().scan("Person").where("addr", "=", "abc").select("pname")
X3 = target().scan("Person").scan("Order").where("Person.addr", "=", "hk").where("Person.phone", "=", "123")


def found(answer):
    return {tuple(r)[:-1]: float(r["probability"]) for r in answer.df.drop("upper").collect()}


@pytest.mark.parametrize("method", METHODS)
def test_worked_examples(spark, method):
    run = lambda q, **o: found(evaluate(q, PERSON, person_mappings(), person_catalog(spark), method, **o))
    assert run(X0) == {("aaa",): 0.5, ("hk",): 0.5}
    assert run(X1) == {("123",): 0.5, ("456",): 0.8, ("789",): 0.2}
    assert run(target().scan("Person").where("addr", "=", "aaa").select("pname")) == {("Alice",): 0.5, ("Cindy",): 0.9}
    assert run(target().scan("Person").where("phone", "=", "000").count()) == {(0,): 1.0}


def test_unmatched_as_null(spark):
    q = target().scan("Person").where("addr", "=", "aaa").select("pname")
    answer = evaluate(q, PERSON, person_mappings(), person_catalog(spark), "query_sharing", unmatched="null")
    assert found(answer) == {("Alice",): 0.5, ("Cindy",): 0.9, (None,): 0.1}


def test_trace_example(spark):
    answer = evaluate(X3, PERSON, person_mappings(), person_catalog(spark), "operator_sharing")
    rows = [r.asDict() for r in answer.df.collect()]
    assert len(rows) == 4 and {r["person__customer__cid"] for r in rows} == {"t1", "t2"}
    assert all(float(r["probability"]) == 0.2 for r in rows)
    assert answer.null_mass().first()[0] == pytest.approx(0.6)


def test_groups_of_the_example():
    groups = partition(person_mappings(), signature_of(X2, PERSON))
    assert [[m.id for m in g] for g in groups] == [[1, 2], [3, 4], [5]]
    assert [r.probability for r in reps_of(X2, PERSON, person_mappings())] == [Decimal("0.5"), Decimal("0.4"), Decimal("0.1")]


@pytest.mark.parametrize("name", WORKLOADS)
def test_trie_equals_hash(name):
    make, schema = WORKLOADS[name]
    key = signature_of(make(), SCHEMAS[schema])
    trie, table = (partition(mapping_set(schema, 100), key, how) for how in ("trie", "hash"))
    assert sorted(tuple(m.id for m in g) for g in trie) == sorted(tuple(m.id for m in g) for g in table)


def test_mapping_sets():
    for schema in "ABC":
        check(mapping_set(schema, 100))
    first = mapping_set("A", 5)
    assert [round(float(m.probability), 6) for m in first] == [0.200117, 0.200019, 0.200019, 0.199922, 0.199922]
    ms = mapping_set("A", 100)
    pairs = [overlap(a, b) for i, a in enumerate(ms) for b in ms[i + 1 :]]
    assert sum(pairs) / len(pairs) == pytest.approx(0.70, abs=0.01)
    assert len(reps_of(WORKLOADS["w1"][0](), SCHEMAS["A"], ms)) == 11


def test_entropy():
    assert entropy([0.7, 0.1, 0.1, 0.1]) == pytest.approx(1.3568, abs=1e-4)
    assert entropy([5]) == 0


def test_topk_table():
    run = history([(Decimal("0.5"), set()), (Decimal("0.2"), {"a"}), (Decimal("0.2"), {"a", "b", "c"}), (Decimal("0.1"), {"b"})], 1)
    assert [(float(u), float(t)) for u, t, _ in run] == [(0.5, 0.0), (0.3, 0.2), (0.1, 0.4)]
    assert run[-1][2]["a"] == (Decimal("0.4"), Decimal("0.5")) and run[-1][2]["b"] == (Decimal("0.2"), Decimal("0.3"))


def test_topk_needs_k_tuples():
    run = history([(Decimal("0.5"), {"a"}), (Decimal("0.5"), {"a"})], 3)
    assert len(run) == 2 and run[-1][2] == {"a": (Decimal(1), Decimal(1))}


@pytest.mark.parametrize("k", [1, 2, 3, 10])
def test_bounded_topk_equals_exact(spark, k):
    catalog = person_catalog(spark)
    exact = found(evaluate(X1, PERSON, person_mappings(), catalog, "topk_exact", k=k, inner="operator_sharing"))
    bounded = found(evaluate(X1, PERSON, person_mappings(), catalog, "topk", k=k, refine=True))
    assert bounded == exact


def test_strategies_on_a_skewed_set():
    rows = "xapw xaqu xdpw yapw yasv ybpw zapu zapw zaqv zcpu".split()
    schema = TargetSchema("skew", {f"T.o{k}": () for k in range(1, 5)})
    reps = [Rep(i, m := Mapping(i, Decimal("0.1"), {f"T.o{k + 1}": f"s.{k}{c}" for k, c in enumerate(row)}), (i,), m.probability) for i, row in enumerate(rows)]
    query = target().scan("T")
    for k in range(1, 5):
        query = query.where(f"o{k}", "=", 1)
    ran = {}
    for strategy in ("snf", "sef"):
        trace = Trace(query, schema, reps, None, strategy)
        trace.leaves()
        ran[strategy] = trace.stats.source_ops
    assert ran == {"snf": 28, "sef": 24}


def test_masses_partition():
    make, schema = WORKLOADS["w9"]
    ms = mapping_set(schema, 100)
    reps = reps_of(make(), SCHEMAS[schema], ms)
    assert sum(r.probability for r in reps) == 1
    trace = Trace(make(), SCHEMAS[schema], reps, None, "sef")
    assert sum(s.mass for s in trace.leaves()) == 1


SF = "/root/testdata/sf0.001"


def run(spark, name, method, **options):
    make, schema = WORKLOADS[name]
    return evaluate(make(), SCHEMAS[schema], mapping_set(schema, 100), Catalog(spark, SF), method, **options)


def test_mask_reads_each_fragment_once(spark):
    for name in ("w1", "w7"):
        make, schema = WORKLOADS[name]
        reps = reps_of(make(), SCHEMAS[schema], mapping_set(schema, 100))
        fragments = {f for r in reps for f in rewrite(make(), SCHEMAS[schema], r.mapping).fragments()}
        assert run(spark, name, "mask").scans() == len(fragments)


@pytest.mark.parametrize("name", ["w4", "w7"])
def test_operators_are_shared_in_execution(spark, name):
    """Fewer reads of relations than one source query after another, and the same answer."""
    alone, whole = run(spark, name, "query_sharing"), run(spark, name, "global_plan", budget_s=1.0)
    shared = run(spark, name, "operator_sharing")
    assert shared.stats.stored and shared.scans() < alone.scans() and whole.scans() < alone.scans()
    answers = [sorted(map(str, x.rounded().collect())) for x in (alone, whole, shared)]
    assert answers[0] == answers[1] == answers[2]
    cached = run(spark, name, "operator_sharing", hold="memory")
    assert sorted(map(str, cached.rounded().collect())) == answers[0]
    cached.release()
    assert not cached.shared.cached


@pytest.mark.parametrize("method", ["operator_sharing", "query_sharing", "per_mapping", "distinct_source", "global_plan"])
def test_options_give_one_answer(spark, method):
    catalog = person_catalog(spark)
    base = found(evaluate(X1, PERSON, person_mappings(), catalog, method))
    tried = {"cover_join": "fk", "factor": False, "submit": "sequential", "scope": "all", "strategy": "random", "weight": "mass", "how": "hash", "probe": False, "hold": "never"}
    for name, value in tried.items():
        if name in USES[method] and name != "scope":
            assert found(evaluate(X1, PERSON, person_mappings(), catalog, method, **{name: value})) == base
    kept = evaluate(X1, PERSON, person_mappings(), catalog, method, duplicates="keep").df.groupBy("phone").sum("probability").collect()
    assert {(r[0],): float(r[1]) for r in kept} == base


def test_null_answer_of_all_methods(spark):
    for method in METHODS:
        rows = evaluate(X3.select("Person.pname"), PERSON, person_mappings(), person_catalog(spark), method, null_answer=True).df.collect()
        assert [float(r["probability"]) for r in rows if r["is_null_answer"]] == pytest.approx([0.6]), method


def test_no_mapping_with_partners(spark):
    bare = [Mapping(1, Decimal(1), {"Person.addr": "customer.oaddr"})]
    for method in [*METHODS, "topk"]:
        answer = evaluate(X0, PERSON, bare, person_catalog(spark), method)
        assert answer.df.count() == 0 and {"addr", "probability"} <= set(answer.df.columns)


def test_lineage_and_new_probabilities(spark):
    for method in ("query_sharing", "operator_sharing", "distinct_source", "global_plan", "per_mapping"):
        answer = evaluate(X1, PERSON, person_mappings(), person_catalog(spark), method)
        assert {r["phone"]: r["mapping_ids"] for r in answer.lineage().collect()} == {"123": [1, 2], "456": [1, 2, 3, 5], "789": [4]}
        other = answer.reweight({1: Decimal("0.1"), 2: Decimal("0.1"), 3: Decimal("0.1"), 4: Decimal("0.1"), 5: Decimal("0.6")})
        assert found(other) == pytest.approx({("123",): 0.2, ("456",): 0.9, ("789",): 0.1})


@pytest.mark.parametrize("options", [{}, {"bounds": "frozen"}, {"visit": "mass"}, {"ties": "any"}, {"batch": 1}, {"bounds": "frozen", "batch": 1, "visit": "mass"}])
def test_bounds_hold_on_data(spark, options):
    catalog = person_catalog(spark)
    exact = {tuple(r)[:-1]: r["probability"] for r in evaluate(X1, PERSON, person_mappings(), catalog, "query_sharing").df.collect()}
    least = sorted(exact.values(), reverse=True)
    for k in (1, 8):
        rows = evaluate(X1, PERSON, person_mappings(), catalog, "topk", k=k, **options).df.collect()
        assert len(rows) == min(k, len(exact))
        assert all(r["probability"] <= exact[tuple(r)[:-2]] <= r["upper"] for r in rows)
        assert all(exact[tuple(r)[:-2]] >= least[len(rows) - 1] for r in rows)


def test_frozen_bounds_in_the_table():
    run_ = history([(Decimal("0.5"), set()), (Decimal("0.2"), {"a"}), (Decimal("0.2"), {"a", "b", "c"}), (Decimal("0.1"), {"b"})], 1, bounds="frozen")
    assert run_[1][2]["a"] == (Decimal("0.2"), Decimal("0.5")) and run_[2][2]["b"] == (Decimal("0.2"), Decimal("0.3"))
    assert history([(Decimal("0.6"), {"a"}), (Decimal("0.4"), {"b"})], 1)[-1][2] == {"a": (Decimal("0.6"), Decimal("1.0"))}


def test_a_set_of_mappings_is_kept_and_loaded(spark, tmp_path):
    from polymap.sources.model import from_json, load, pairs_frame, save, validity

    ms = person_mappings()
    for form in ("parquet", "json", "csv", "orc"):
        save(spark, ms, str(tmp_path / form), form)
        assert [(m.id, m.probability, m.partner) for m in load(spark, str(tmp_path / form), form)] == [(m.id, m.probability, m.partner) for m in ms]
    assert validity(pairs_frame(spark, ms)).count() == 0
    twice = pairs_frame(spark, ms).unionByName(pairs_frame(spark, ms[:1]))
    assert {r["mapping_id"] for r in validity(twice).collect()} == {1}
    text = '[{"id": 1, "probability": "0.4", "partner": {"a.b": "c.d"}}, {"id": 2, "probability": 0.6, "partner": {}}]'
    assert [m.probability for m in from_json(text)] == [Decimal("0.4"), Decimal("0.6")]


@pytest.mark.parametrize("seed", range(5))
def test_ranking_against_all_matchings(seed):
    import itertools
    import random

    draw = random.Random(seed)
    targets = [f"T.{c}" for c in "abcd"]
    schema = TargetSchema("t", {t: tuple((f"s.{k}", draw.randrange(1, 99)) for k in draw.sample(range(5), 3)) for t in targets})
    every = []
    for choice in itertools.product(*([None, *schema.candidates[t]] for t in targets)):
        used = [c[0] for c in choice if c]
        if len(set(used)) == len(used):
            every.append((sum(c[1] for c in choice if c), {t: c[0] for t, c in zip(targets, choice, strict=True) if c}))
    every.sort(key=lambda x: (-x[0], sorted((s, t) for t, s in x[1].items())))
    got = best_mappings(schema, 12)
    assert [m.partner for m in got] == [p for _, p in every[:12]]
    total = sum(s for s, _ in every[:12])
    assert [float(m.probability) for m in got] == pytest.approx([s / total for s, _ in every[:12]])
