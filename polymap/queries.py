"""The engine's queries and their reference SQL."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from decimal import Decimal

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import side_queries, world_queries
from .functions.metrics import loss, mean_overlap, operator_groups
from .operators.answers import shuffles_in
from .operators.counts import counted, reads_of
from .operators.methods import evaluate
from .plans import oracle
from .plans.algebra import Query, Select, target
from .plans.rewrite import operator_label, partition, represent, reps_of, signature_of
from .plans.trace import Trace
from .plans.workloads import WORKLOADS, selections, self_joins
from .sources.catalog import Catalog
from .sources.durable import durable
from .sources.model import Mapping, pairs_frame
from .sources.schemas import PERSON, SCHEMAS, mapping_set, person_catalog, person_mappings

H = 100
LONGEST = (1 << 63) - 1
Run = Callable[[SparkSession, str], DataFrame]


def _value_type(query: Query) -> str | None:
    return ("DOUBLE" if query.aggregate.kind == "sum" else "BIGINT") if query.aggregate else None


def _finish(df: DataFrame, query: Query) -> DataFrame:
    if query.aggregate and query.aggregate.kind == "sum":
        df = df.withColumn("value", F.col("value").cast("double"))
    return df


def _workload(name: str, method: str, h: int, **options) -> Run:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        make, schema = WORKLOADS[name]
        return _finish(evaluate(make(), SCHEMAS[schema], mapping_set(schema, h), Catalog(spark, sf_dir), method, **options).rounded().drop("upper"), make())

    return run


def _simple(query: Query, schema: str, h: int, method: str) -> Run:
    return lambda spark, sf_dir: evaluate(query, SCHEMAS[schema], mapping_set(schema, h), Catalog(spark, sf_dir), method).rounded()


def _count(query: Query, schema: str, h: int) -> Run:
    """Counts of source tuples: a long, or, where one of them does not fit, 38 digits."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return narrowed(evaluate(query, SCHEMAS[schema], mapping_set(schema, h), Catalog(spark, sf_dir), "operator_sharing", counts="wide").rounded())

    return run


def narrowed(counts: DataFrame) -> DataFrame:
    stored = durable(counts)  # a row for each different count
    return stored if stored.where(F.col("value") > F.lit(LONGEST).cast("decimal(38,0)")).count() else stored.withColumn("value", F.col("value").cast("bigint"))


def _example(query: Query, method: str) -> Run:
    return lambda spark, sf_dir: evaluate(query, PERSON, person_mappings(), person_catalog(spark), method).rounded()


X0 = target().scan("Person").where("phone", "=", "123").select("addr")
X1 = target().scan("Person").where("addr", "=", "aaa").select("phone")
X6 = target().scan("Person").where("phone", "=", "000").count()
X7 = target().scan("Person").where("addr", "=", "aaa").select("pname")
EXAMPLES = {"x0": (X0, "SELECT * FROM (VALUES ('aaa', 0.5::DOUBLE), ('hk', 0.5)) AS t(addr, probability)"), "x1": (X1, "SELECT * FROM (VALUES ('123', 0.5::DOUBLE), ('456', 0.8), ('789', 0.2)) AS t(phone, probability)"), "x6": (X6, "SELECT 0::BIGINT AS value, 1.0::DOUBLE AS probability"), "x7": (X7, "SELECT * FROM (VALUES ('Alice', 0.5::DOUBLE), ('Cindy', 0.9)) AS t(pname, probability)")}


def _groups(name: str) -> Run:
    """The groups of a workload's mappings, by hashing signatures in one small shuffle, and the source rows that each reads."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        make, schema = WORKLOADS[name]
        named = sorted({a for x in make().attributes().values() for a in x})
        partner = pairs_frame(spark, mapping_set(schema, H)).groupBy("mapping_id", "probability").agg(F.map_from_entries(F.collect_list(F.struct("target", "source"))).alias("m"))
        signature = F.concat_ws(",", *(F.coalesce(F.col("m")[a], F.lit("-")) for a in named))
        groups = partner.groupBy(signature.alias("signature")).agg(F.min("mapping_id").alias("first"), F.count("*").alias("n_mappings"), F.round(F.sum("probability").cast("double"), 9).alias("probability"))
        read = counted(Catalog(spark, sf_dir), {m.id: reads_of(make(), m) for m in _firsts(name)}).groupBy("number").agg(F.sum("n_rows").alias("n_rows"))
        return groups.join(read, groups["first"] == read["number"], "left").select("signature", "n_mappings", "probability", F.coalesce("n_rows", F.lit(0).cast("long")).alias("n_rows"))

    return run


def _firsts(name: str) -> list[Mapping]:
    """The mapping with the smallest id of each group."""
    make, schema = WORKLOADS[name]
    named = sorted({a for x in make().attributes().values() for a in x})
    found: dict[tuple, Mapping] = {}
    for m in sorted(mapping_set(schema, H), key=lambda m: m.id):
        found.setdefault(tuple(m.partner.get(a, "-") for a in named), m)
    return list(found.values())


def _groups_sql(name: str) -> str:
    make, schema = WORKLOADS[name]
    named = sorted({a for x in make().attributes().values() for a in x})
    columns = ", ".join(f"coalesce(max(source) FILTER (target = '{a}'), '-')" for a in named)
    groups = f"SELECT signature, count(*) AS n_mappings, round(CAST(sum(probability) AS DOUBLE), 9) AS probability FROM (SELECT mapping_id, any_value(probability) AS probability, concat_ws(',', {columns}) AS signature FROM {oracle.pairs_values(mapping_set(schema, H))} GROUP BY mapping_id) GROUP BY signature"
    rows = {",".join(m.partner.get(a, "-") for a in named): oracle.read_sql(make(), m) for m in mapping_set(schema, H)}
    read = " UNION ALL ".join(f"SELECT '{s}' AS signature, CAST({text} AS BIGINT) AS n_rows" for s, text in rows.items())
    return f"SELECT g.*, r.n_rows FROM ({groups}) g JOIN ({read}) r USING (signature)"


def _overlap_sql(schema: str, h: int) -> str:
    return f"""WITH p AS (SELECT mapping_id, list(source || '>' || target) AS c FROM {oracle.pairs_values(mapping_set(schema, h))} GROUP BY mapping_id)
SELECT round(avg(len(list_intersect(a.c, b.c)) / (len(a.c) + len(b.c) - len(list_intersect(a.c, b.c)))), 9) AS mean_overlap FROM p a JOIN p b ON a.mapping_id < b.mapping_id"""


def _overlap(schema: str, h: int) -> Run:
    return lambda spark, sf_dir: mean_overlap(pairs_frame(spark, mapping_set(schema, h))).select(F.round("mean_overlap", 9).alias("mean_overlap"))


def _null_mass(name: str, method: str = "query_sharing") -> Run:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        make, schema = WORKLOADS[name]
        return evaluate(make(), SCHEMAS[schema], mapping_set(schema, H), Catalog(spark, sf_dir), method).null_mass().select(F.round("null_mass", 9).alias("null_mass"))

    return run


def _null_mass_sql(name: str) -> str:
    make, schema = WORKLOADS[name]
    parts = [f"SELECT CAST('{m.probability}' AS DECIMAL(20,10)) AS p WHERE EXISTS ({text})" for m in mapping_set(schema, H) if (text := oracle.mapping_sql(make(), SCHEMAS[schema], m))]
    return f"SELECT round(CAST(1 - coalesce(sum(p), 0) AS DOUBLE), 9) AS null_mass FROM ({' UNION ALL '.join(parts)})"


def _answer(spark: SparkSession, sf_dir: str, name: str, method: str = "operator_sharing", h: int = H):
    make, schema = WORKLOADS[name]
    return evaluate(make(), SCHEMAS[schema], mapping_set(schema, h), Catalog(spark, sf_dir), method)


def _oracle(name: str, h: int) -> str:
    make, schema = WORKLOADS[name]
    return oracle.answer_sql(make(), SCHEMAS[schema], mapping_set(schema, h), _value_type(make()))


def entropy_by_operator(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups and entropy of each operator, and the expected number of source rows that it keeps over all mappings."""
    make, schema = WORKLOADS["w1"]
    query, mappings = make(), mapping_set(schema, H)
    rows = [(k, n, round(e, 9)) for k, _, n, e in operator_groups(query, SCHEMAS[schema], mappings)]
    reads, weighed = {}, []
    for k, op in enumerate(query.operators()):
        named: dict[str, list[str]] = {}
        for alias, a in [(op.alias, op.attribute)] if isinstance(op, Select) else op.columns:
            named.setdefault(alias, []).append(a)
        own = query if isinstance(op, Select) else replace(query, selects=())
        for r in represent(partition(mappings, lambda m, op=op: operator_label(query, SCHEMAS[schema], op, m))):
            weighed.append((len(weighed), k, r.probability))
            reads[len(reads)] = reads_of(own, r.mapping, named)
    mass = spark.createDataFrame(weighed, "number int, operator int, mass decimal(20,10)")
    kept = counted(Catalog(spark, sf_dir), reads).join(mass, "number").groupBy("operator").agg(F.round(F.sum(F.col("mass") * F.col("n_rows").cast("decimal(12,0)")).cast("double"), 6).alias("expected_rows"))
    return spark.createDataFrame(rows, "operator int, n_groups int, entropy double").join(kept, "operator")


def source_ops_by_strategy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operators that each strategy runs, on metadata alone."""
    rows = []
    for name, (make, schema) in WORKLOADS.items():
        reps = reps_of(make(), SCHEMAS[schema], mapping_set(schema, H))
        for strategy in ("random", "snf", "sef"):
            trace = Trace(make(), SCHEMAS[schema], reps, None, strategy)
            trace.leaves()
            rows.append((name, strategy, len(reps), trace.stats.source_ops, trace.stats.leaves))
    return spark.createDataFrame(rows, "workload string, strategy string, reps int, source_ops int, leaves int")


def expected_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _answer(spark, sf_dir, "w5").expected().select(F.round("expected", 3).alias("expected"), F.round("variance", 3).alias("variance"))


def loss_of_best(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = loss(_answer(spark, sf_dir, "w7", "best"), _answer(spark, sf_dir, "w7", "query_sharing"))
    return found.withColumn("missed_mass", F.round("missed_mass", 6))


def _loss_sql() -> str:
    make, schema = WORKLOADS["w7"]
    best = oracle.answer_sql(make(), SCHEMAS[schema], mapping_set(schema, H)[:1])
    missed = f"NOT EXISTS (SELECT 1 FROM ({best}) b WHERE b.item_num IS NOT DISTINCT FROM w.item_num AND b.deliver_to IS NOT DISTINCT FROM w.deliver_to)"
    return f"SELECT count(*) AS n_tuples, count(*) FILTER (missed) AS n_missed, round(coalesce(sum(probability) FILTER (missed), 0), 6) AS missed_mass FROM (SELECT w.*, {missed} AS missed FROM ({_oracle('w7', H)}) w)"


def _entropy_sql() -> str:
    """Groups of the mappings by what each of the first workload's operators reads, and the rows that it keeps."""
    make, schema = WORKLOADS["w1"]
    query, parts = make(), []
    for k, (read, selects) in enumerate([*(([(s.alias, s.attribute)], (s,)) for s in query.selects), (list(query.projection), ())]):
        columns = ", ".join(f"coalesce(max(source) FILTER (target = '{a}'), '-')" for _, a in read)
        groups = f"SELECT count(*)::DOUBLE / {H} AS f FROM (SELECT concat_ws(',', {columns}) AS signature FROM {oracle.pairs_values(mapping_set(schema, H))} GROUP BY mapping_id) GROUP BY signature"
        rows = " + ".join(f"CAST('{m.probability}' AS DECIMAL(20,10)) * CAST({oracle.read_sql(replace(query, selects=selects), m, read)} AS DECIMAL(12,0))" for m in mapping_set(schema, H))
        parts.append(f"SELECT CAST({k} AS INTEGER) AS operator, CAST(count(*) AS INTEGER) AS n_groups, round(-sum(f * log2(f)), 9) AS entropy, round(CAST(any_value(({rows})) AS DOUBLE), 6) AS expected_rows FROM ({groups})")
    return " UNION ALL ".join(parts)


def ranked_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _answer(spark, sf_dir, "w7").numbered().select("item_num", "deliver_to", F.col("dense_rank").cast("int"), F.col("rank").cast("long"), F.round(F.col("probability").cast("double"), 9).alias("probability"))


def topk_bounds(name: str, k: int, **options) -> Run:
    """The k winners of a walk that stops early, and whether the exact probability lies in the bounds of each."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        make, schema = WORKLOADS[name]
        found = evaluate(make(), SCHEMAS[schema], mapping_set(schema, H), Catalog(spark, sf_dir), "topk", k=k, **options).df
        whole = _answer(spark, sf_dir, name, "query_sharing").df.withColumnRenamed("probability", "exact")
        names = [c for c in found.columns if c not in ("probability", "upper")]
        both = found.join(whole, [found[c].eqNullSafe(whole[c]) for c in names], "left")
        within = (F.col("probability") <= F.col("exact")) & (F.col("exact") <= F.col("upper"))
        return both.select(*(found[c] for c in names), F.coalesce(within, F.lit(False)).alias("within"))

    return run


def topk_visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Leaves and mass that the walk visits for k from 1 to 20."""
    rows = []
    for name in ("w4", "w7", "w10"):
        make, schema = WORKLOADS[name]
        for k in (1, 2, 5, 10, 20):
            answer = evaluate(make(), SCHEMAS[schema], mapping_set(schema, H), Catalog(spark, sf_dir), "topk", k=k, visit="mass", ties="any", batch=1)
            rows.append((name, k, answer.stats.leaves, float(answer.stats.log[-1][1])))
    return spark.createDataFrame(rows, "workload string, k int, leaves int, mass double")


def scans_by_method(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reads of relations, stored results and exchanges of the final plan, by workload and method."""
    rows = []
    for name in ("w1", "w4", "w7", "w9"):
        for method in ("query_sharing", "operator_sharing", "global_plan", "mask"):
            make, schema = WORKLOADS[name]
            options = {"budget_s": 2.0} if method == "global_plan" else {}
            answer = evaluate(make(), SCHEMAS[schema], mapping_set(schema, H), Catalog(spark, sf_dir), method, **options)
            rows.append((name, method, answer.scans(), answer.stats.stored, shuffles_in(answer.df)))
    return spark.createDataFrame(rows, "workload string, method string, scans int, stored int, exchanges int")


def lineage_w7(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = _answer(spark, sf_dir, "w7").lineage()
    return found.select("item_num", "deliver_to", F.array_join(F.col("mapping_ids").cast("array<string>"), ",").alias("mapping_ids"))


def _lineage_sql() -> str:
    make, schema = WORKLOADS["w7"]
    parts = [f"SELECT *, {m.id} AS id FROM ({text})" for m in mapping_set(schema, H) if (text := oracle.mapping_sql(make(), SCHEMAS[schema], m))]
    return f"SELECT item_num, deliver_to, string_agg(CAST(id AS VARCHAR), ',' ORDER BY id) AS mapping_ids FROM ({' UNION ALL '.join(parts)}) GROUP BY item_num, deliver_to"


def _other_masses(schema: str) -> dict[int, Decimal]:
    """Other probabilities of the same mappings: by rank, the first the heaviest."""
    ms = mapping_set(schema, H)
    shares = {m.id: (Decimal(2 * (len(ms) - k)) / Decimal(len(ms) * (len(ms) + 1))).quantize(Decimal("0.0000000001")) for k, m in enumerate(ms)}
    shares[ms[-1].id] += 1 - sum(shares.values())
    return shares


def reweighted_w9(spark: SparkSession, sf_dir: str) -> DataFrame:
    make, schema = WORKLOADS["w9"]
    return _finish(_answer(spark, sf_dir, "w9").reweight(_other_masses(schema)).rounded(), make())


def _reweighted_sql() -> str:
    make, schema = WORKLOADS["w9"]
    masses = _other_masses(schema)
    return oracle.answer_sql(make(), SCHEMAS[schema], [replace(m, probability=masses[m.id]) for m in mapping_set(schema, H)], "DOUBLE")


def certain_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _answer(spark, sf_dir, "w6", "query_sharing").certain().drop("probability")


def registered() -> tuple[dict[str, Run], dict[str, str]]:
    queries: dict[str, Run] = {}
    sql: dict[str, str] = {}

    def add(name: str, run: Run, text: str | None = None) -> None:
        queries[name] = run
        if text:
            sql[name] = text

    for w in WORKLOADS:
        for method in ("operator_sharing", "query_sharing", "mask"):
            add(f"{w}_{method}", _workload(w, method, H), _oracle(w, H))
        add(f"groups_{w}", _groups(w), _groups_sql(w))
    for w in WORKLOADS:
        add(f"{w}_per_mapping", _workload(w, "per_mapping", H, submit="sequential"), _oracle(w, H))
        add(f"{w}_distinct_source", _workload(w, "distinct_source", H), _oracle(w, H))
        add(f"{w}_global_plan", _workload(w, "global_plan", H, budget_s=2.0), _oracle(w, H))
        make, schema = WORKLOADS[w]
        add(f"{w}_best", _workload(w, "best", H), oracle.answer_sql(make(), SCHEMAS[schema], mapping_set(schema, H)[:1], _value_type(make())))
    for strategy in ("snf", "random", "sef_cost"):
        add(f"w4_operator_sharing_{strategy}", _workload("w4", "operator_sharing", H, strategy=strategy), _oracle("w4", H))
    for w in ("w4", "w7", "w10"):
        make, _ = WORKLOADS[w]
        names = ["value"] if make().aggregate else [t.split(".")[1] for _, t in make().projection]
        text = f"SELECT * FROM ({_oracle(w, H)}) ORDER BY probability DESC, {', '.join(f'{n} NULLS FIRST' for n in names)} LIMIT 5"
        add(f"topk_exact_{w}", _workload(w, "topk_exact", H, k=5, inner="operator_sharing"), text)
        add(f"topk_{w}", _workload(w, "topk", H, k=5, refine=True), text)
        for k, options in ((1, {}), (5, {}), (5, {"bounds": "frozen", "batch": 1}), (10, {"visit": "mass"})):
            winners = f"SELECT {', '.join(names)}, true AS within FROM (SELECT * FROM ({_oracle(w, H)}) ORDER BY probability DESC, {', '.join(f'{n} NULLS FIRST' for n in names)} LIMIT {k})"
            add(f"topk_bounds_{w}_{k}{'_frozen' if 'bounds' in options else '_mass' if 'visit' in options else ''}", topk_bounds(w, k, **options), winners)
    add("topk_visits", topk_visits)
    add("scans_by_method", scans_by_method)
    add("lineage_w7", lineage_w7, _lineage_sql())
    add("reweighted_w9", reweighted_w9, _reweighted_sql())
    make, _ = WORKLOADS["w6"]
    add("certain_answers_w6", certain_answers, f"SELECT {', '.join(t.split('.')[1] for _, t in make().projection)} FROM ({_oracle('w6', H)}) WHERE probability = 1")
    for w in ("w1", "w4", "w7"):  # how many source tuples there are, where the tuples themselves are a product
        make, schema = WORKLOADS[w]
        whole = replace(make(), projection=None).count()
        add(f"{w}_count", _count(whole, schema, H), oracle.answer_sql(whole, SCHEMAS[schema], mapping_set(schema, H), "BIGINT"))
    for w in ("w3", "w6", "w8"):
        make, schema = WORKLOADS[w]
        whole = replace(make(), projection=None)
        for method in ("query_sharing", "operator_sharing", "mask"):
            add(f"{w}_source_{method}", _simple(whole, schema, H, method), oracle.source_sql(whole, SCHEMAS[schema], mapping_set(schema, H)))
    for n in (1, 3, 5):
        add(f"selections_{n}", _simple(selections(n), "A", H, "operator_sharing"), oracle.answer_sql(selections(n), SCHEMAS["A"], mapping_set("A", H)))
    for n in (1, 2, 3):
        add(f"self_joins_{n}", _simple(self_joins(n), "A", H, "operator_sharing"), oracle.answer_sql(self_joins(n), SCHEMAS["A"], mapping_set("A", H)))
    for x, (query, text) in EXAMPLES.items():
        for method in ("per_mapping", "query_sharing", "operator_sharing", "mask"):
            add(f"{x}_{method}", _example(query, method), text)
    for schema in "ABC":
        add(f"overlap_{schema.lower()}", _overlap(schema, H), _overlap_sql(schema, H))
    for w in ("w1", "w6", "w7"):
        add(f"null_mass_{w}", _null_mass(w), _null_mass_sql(w))
        add(f"null_mass_mask_{w}", _null_mass(w, "mask"), _null_mass_sql(w))
    add("entropy_by_operator", entropy_by_operator, _entropy_sql())
    add("source_ops_by_strategy", source_ops_by_strategy)
    add("expected_count_w5", expected_count, f"SELECT round(sum(value * probability), 3) AS expected, round(sum(value * value * probability) - sum(value * probability) * sum(value * probability), 3) AS variance FROM ({_oracle('w5', H)})")
    add("loss_of_best_w7", loss_of_best, _loss_sql())
    add("ranked_answers_w7", ranked_answers, f"SELECT item_num, deliver_to, CAST(dense_rank() OVER (ORDER BY probability DESC) AS INTEGER) AS dense_rank, rank() OVER (ORDER BY probability DESC) AS rank, probability FROM ({_oracle('w7', H)})")
    add("threshold_w7", lambda spark, sf_dir: evaluate(WORKLOADS["w7"][0](), SCHEMAS["B"], mapping_set("B", H), Catalog(spark, sf_dir), "mask").df.where("probability >= 0.2").select("item_num", "deliver_to", F.round(F.col("probability").cast("double"), 9).alias("probability")), f"SELECT * FROM ({_oracle('w7', H)}) WHERE probability >= 0.2")
    for more in (side_queries.registered(), world_queries.registered()):
        queries, sql = queries | more[0], sql | more[1]
    return queries, sql
