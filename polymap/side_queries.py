"""Queries of what surrounds the evaluators: matcher, nested schemas, SQL, joins, groups; and their reference SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.grouping import distribution, grouped, tail
from .operators.joins import as_of, overlap_join, range_join, salted_join
from .operators.methods import evaluate, set_operation
from .plans import oracle
from .plans.algebra import target
from .plans.sql import parse, parse_set
from .plans.workloads import WORKLOADS
from .sources.catalog import RELATIONS, Catalog
from .sources.matcher import SYNONYMS, WEIGHTS, family, score_pairs, source_attributes, target_attributes, value_overlap
from .sources.nested import flatten, nest
from .sources.schemas import SCHEMAS, mapping_set

H = 100
Run = Callable[[SparkSession, str], DataFrame]
W1_SQL = "SELECT client_no, priority, invoice_to FROM PO WHERE client_no = 7 AND priority IN ('2-HIGH', 'BUILDING') AND invoice_to IN ('Customer#000000007', 'Supplier#000000007')"
W3_SQL = "SELECT Item1.order_num, PO.client_no FROM PO, Item AS Item1 JOIN Item Item2 ON Item1.order_num = Item2.order_num WHERE PO.client_no = 7 AND Item1.item_num = 1 AND PO.order_num = Item1.order_num"
W9_SQL = "SELECT SUM(price) FROM PO, Item WHERE client_no = 7 AND bill_area IN ('NATION_7', 'ASIA') AND item_num = 1"
SET_SQL = "SELECT area FROM PO WHERE area IN ('NATION_7', 'ASIA', 'NATION_8') {kind} SELECT area FROM PO WHERE area IN ('ASIA', 'NATION_8')"


def _rounded(df: DataFrame) -> DataFrame:
    return df.withColumn("probability", F.round(F.col("probability").cast("double"), 9))


def match(schema: str) -> Run:
    return lambda spark, sf_dir: score_pairs(spark, source_attributes(Catalog(spark, sf_dir), RELATIONS), target_attributes(SCHEMAS[schema]))


def match_sql(schema: str) -> str:
    # The columns of the source relations, with their families of types.
    columns = "region: r_regionkey n, r_name s; nation: n_nationkey n, n_name s, n_regionkey n; customer: c_custkey n, c_name s, c_nationkey n, c_acctbal n, c_mktsegment s; supplier: s_suppkey n, s_name s, s_nationkey n, s_acctbal n; part: p_partkey n, p_name s, p_brand s, p_type s, p_size n, p_retailprice n; orders: o_orderkey n, o_custkey n, o_orderstatus s, o_totalprice n, o_orderdate t, o_orderpriority s; lineitem: l_orderkey n, l_partkey n, l_suppkey n, l_linenumber n, l_quantity n, l_extendedprice n, l_discount n, l_tax n, l_returnflag s, l_linestatus s, l_shipdate t; events: event_id n, ts t, user_id n, event_type s, value n, props s"
    full = {"n": "number", "s": "string", "t": "time"}
    sources = [(f"{relation.strip()}.{c.split()[0]}", full[c.split()[1]]) for part in columns.split(";") for relation, _, rest in [part.partition(":")] for c in rest.split(",")]
    targets = [(a, family(SCHEMAS[schema].type_of(a))) for a in SCHEMAS[schema].candidates]
    values = lambda rows: ", ".join(f"('{a}', '{f}')" for a, f in rows)
    synonyms = "MAP {" + ", ".join(f"'{k}': '{v}'" for k, v in SYNONYMS.items()) + "}"
    words = f"list_transform(list_filter(regexp_split_to_array(lower(regexp_replace(string_split(a, '.')[-1], '^[a-z]_', '')), '[^a-z0-9]+'), lambda w: w <> ''), lambda w: coalesce({synonyms}[w], w))"
    grams = "list_distinct(list_transform(range(1, length(n) + 2), lambda i: substring('  ' || n || ' ', i, 3)))"

    def side(rows: list[tuple[str, str]]) -> str:
        return f"SELECT a, f, w, n, {grams} AS g FROM (SELECT a, f, list_distinct(w0) AS w, array_to_string(list_filter(w0, lambda x, i: list_position(w0, x) = i), '') AS n FROM (SELECT a, f, {words} AS w0 FROM (VALUES {values(rows)}) AS v(a, f)))"

    both = "len(list_intersect(s.w, t.w))"
    score = f"round({WEIGHTS[0]} * coalesce({both} / nullif(len(s.w) + len(t.w) - {both}, 0), 0.0::DOUBLE) + {WEIGHTS[1]} * (2.0::DOUBLE * len(list_intersect(s.g, t.g)) / (len(s.g) + len(t.g))) + {WEIGHTS[2]} * (1.0::DOUBLE - levenshtein(s.n, t.n) / greatest(length(s.n), length(t.n), 1)), 6)"
    return f"SELECT target, source, CAST(score AS DOUBLE) AS score FROM (SELECT t.a AS target, s.a AS source, {score} AS score FROM ({side(targets)}) t JOIN ({side(sources)}) s ON s.f = t.f) WHERE score >= 0.3"


def overlap_of_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = [("orders.o_orderkey", "lineitem.l_orderkey"), ("orders.o_custkey", "customer.c_custkey"), ("customer.c_custkey", "events.user_id"), ("customer.c_name", "supplier.s_name"), ("lineitem.l_partkey", "part.p_partkey")]
    return value_overlap(Catalog(spark, sf_dir), pairs)


def nested_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_custkey")
    lines = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_orderkey", "l_linenumber", "l_quantity")
    nested = nest(orders, lines, "o_orderkey", "l_orderkey", "lines", ["l_linenumber"])
    return flatten(nested, "orders", "o_orderkey")["orders_lines"]


def from_sql(text: str, schema: str) -> Run:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        found = evaluate(parse(text, SCHEMAS[schema]), SCHEMAS[schema], mapping_set(schema, H), Catalog(spark, sf_dir)).df
        return _rounded(found.withColumn("value", F.col("value").cast("double")) if "value" in found.columns else found)

    return run


def set_query(kind: str) -> Run:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        found, parts = parse_set(SET_SQL.format(kind=kind), SCHEMAS["A"])
        return _rounded(set_operation(found, parts, SCHEMAS["A"], mapping_set("A", H), Catalog(spark, sf_dir)).df)

    return run


def set_sql(kind: str) -> str:
    areas = {"a": "'NATION_7', 'ASIA', 'NATION_8'", "b": "'ASIA', 'NATION_8'"}
    rows = []
    for m in mapping_set("A", H):
        if source := m.partner.get("PO.area"):
            table, column = source.split(".")
            one, two = (f"SELECT {column} AS area FROM {table} WHERE {column} IN ({areas[k]})" for k in "ab")
            rows.append(f"SELECT area, CAST('{m.probability}' AS DECIMAL(20,10)) AS p FROM ({one} {kind} {two})")
    return f"SELECT area, round(CAST(sum(p) AS DOUBLE), 9) AS probability FROM ({' UNION ALL '.join(rows)}) GROUP BY area"


def _events(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet").where(F.col("event_type") == kind)


def click_before_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    errors = _events(spark, sf_dir, "error").select("event_id", "user_id", "ts")
    clicks = _events(spark, sf_dir, "click").select("user_id", F.col("ts").alias("click_ts"))
    return as_of(errors, clicks, ["user_id"], "ts", "click_ts", ["click_ts"]).select("event_id", "user_id", "click_ts")


def _bands(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    suppliers = spark.read.parquet(f"{sf_dir}/supplier.parquet").select("s_suppkey", F.col("s_acctbal").alias("low"), (F.col("s_acctbal") + F.col("s_suppkey") % 300).alias("high"))
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_acctbal", (F.col("c_acctbal") + F.col("c_custkey") % 50).alias("c_high"))
    return suppliers, customers


def customers_in_band(spark: SparkSession, sf_dir: str) -> DataFrame:
    suppliers, customers = _bands(spark, sf_dir)
    return range_join(customers, suppliers, "c_acctbal", "low", "high").groupBy("s_suppkey").agg(F.count("*").alias("n"), F.sum("c_custkey").alias("keys"))


def overlapping_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    suppliers, customers = _bands(spark, sf_dir)
    return overlap_join(suppliers, customers, "low", "high", "c_acctbal", "c_high").groupBy("s_suppkey").agg(F.count("*").alias("n"), F.sum("c_custkey").alias("keys"))


BANDS_SQL = "SELECT s_suppkey, count(*) AS n, CAST(sum(c_custkey) AS BIGINT) AS keys FROM (SELECT s_suppkey, s_acctbal AS low, s_acctbal + s_suppkey % 300 AS high FROM supplier) JOIN (SELECT c_custkey, c_acctbal, c_acctbal + c_custkey % 50 AS c_high FROM customer) ON {on} GROUP BY s_suppkey"


def salted(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.col("user_id").alias("c_custkey"))
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_mktsegment")
    return salted_join(events, customers, ["c_custkey"], share=0.005, salts=8).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


BY = ["Item.quantity", "Item.item_num"]


def groups(form: str, kind: str, having: str | None = None) -> Run:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        query = target().scan("Item").where("item_num", "=", 1).where("quantity", "<", 10)
        answer = grouped(query, SCHEMAS["A"], mapping_set("A", H), Catalog(spark, sf_dir), BY, kind, "Item.rebate" if kind == "sum" else None, form, having)
        return _rounded(answer.df.withColumns({c: F.col(c).cast("double") for c in ("value", "item_num")}))

    return run


def groups_sql(form: str, kind: str, having: str | None = None) -> str:
    masses: dict[str, object] = {}
    for m in mapping_set("A", H):
        read = ["Item.quantity", "Item.item_num", *(["Item.rebate"] if kind == "sum" else [])]
        if any(a not in m.partner for a in read):
            continue
        tables = sorted({m.partner[a].split(".")[0] for a in read})
        q, i = m.partner["Item.quantity"], m.partner["Item.item_num"]
        value = f"sum(CAST({m.partner['Item.rebate']} AS DECIMAL(18,2)))" if kind == "sum" else "count(*)"
        by = {"groupby": "q, i", "rollup": "ROLLUP (q, i)", "cube": "CUBE (q, i)"}[form]
        flag = "0" if form == "groupby" else "GROUPING_ID(q, i)"
        inner = f"SELECT CAST({q} AS DOUBLE) AS q, CAST({i} AS DOUBLE) AS i, {', '.join(t + '.*' for t in tables)} FROM {', '.join(tables)} WHERE {i} = 1 AND {q} < 10"
        text = f"SELECT q, i, CAST({flag} AS BIGINT) AS grouping_id, CAST({value.replace('lineitem.', '')} AS DOUBLE) AS value FROM ({inner}) GROUP BY {by}"
        masses[text] = masses.get(text, 0) + m.probability
    rows = " UNION ALL ".join(f"SELECT *, CAST('{p}' AS DECIMAL(20,10)) AS p FROM ({text})" for text, p in masses.items())
    return f"SELECT q AS quantity, i AS item_num, grouping_id, value, round(CAST(sum(p) AS DOUBLE), 9) AS probability FROM ({rows}) {'WHERE ' + having if having else ''} GROUP BY ALL"


def _count(spark: SparkSession, sf_dir: str):
    make, schema = WORKLOADS["w5"]
    return evaluate(make(), SCHEMAS[schema], mapping_set(schema, H), Catalog(spark, sf_dir))


EDGES = [0.0, 1.0, 5.0, 10.0, 50.0, 100.0]


def _workload_sql(name: str) -> str:
    make, schema = WORKLOADS[name]
    query = make()
    kind = ("DOUBLE" if query.aggregate.kind == "sum" else "BIGINT") if query.aggregate else None
    return oracle.answer_sql(query, SCHEMAS[schema], mapping_set(schema, H), kind)


def registered() -> tuple[dict[str, Run], dict[str, str]]:
    queries: dict[str, Run] = {
        "match_a": match("A"), "match_b": match("B"), "match_c": match("C"), "value_overlap": overlap_of_values, "nested_round_trip": nested_round_trip,
        "sql_w1": from_sql(W1_SQL, "A"), "sql_w3": from_sql(W3_SQL, "A"), "sql_w9": from_sql(W9_SQL, "C"),
        "as_of_join": click_before_error, "range_join": customers_in_band, "overlap_join": overlapping_bands, "salted_join": salted,
        "group_by_count": groups("groupby", "count"), "group_by_sum_having": groups("groupby", "sum", "value > 1"), "rollup_count": groups("rollup", "count"), "cube_sum": groups("cube", "sum"),
        "distribution_w5": lambda spark, sf_dir: distribution(_count(spark, sf_dir), EDGES).withColumn("mass", F.round("mass", 9)),
        "tail_w5": lambda spark, sf_dir: tail(_count(spark, sf_dir), 5).select(F.round("mass", 9).alias("mass")),
    }
    sql = {
        "match_a": match_sql("A"), "match_b": match_sql("B"), "match_c": match_sql("C"),
        "nested_round_trip": "SELECT l_orderkey AS orders_o_orderkey, CAST(row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_quantity) - 1 AS INTEGER) AS position, l_linenumber, l_quantity FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders)",
        "sql_w1": _workload_sql("w1"), "sql_w3": _workload_sql("w3"), "sql_w9": _workload_sql("w9"),
        "as_of_join": "SELECT event_id, user_id, (SELECT max(c.ts) FROM events c WHERE c.event_type = 'click' AND c.user_id = e.user_id AND c.ts <= e.ts) AS click_ts FROM events e WHERE event_type = 'error'",
        "range_join": BANDS_SQL.format(on="c_acctbal BETWEEN low AND high"), "overlap_join": BANDS_SQL.format(on="c_acctbal <= high AND low <= c_high"),
        "salted_join": "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment",
        "group_by_count": groups_sql("groupby", "count"), "group_by_sum_having": groups_sql("groupby", "sum", "value > 1"), "rollup_count": groups_sql("rollup", "count"), "cube_sum": groups_sql("cube", "sum"),
        "tail_w5": f"SELECT round(coalesce(sum(probability) FILTER (value > 5), 0), 9) AS mass FROM ({_workload_sql('w5')})",
        "distribution_w5": f"SELECT CAST(bin AS INTEGER) AS bin, low, high, round(coalesce(sum(probability) FILTER (value >= low AND value < high), 0), 9) AS mass FROM ({_workload_sql('w5')}) CROSS JOIN (VALUES {', '.join(f'({k}, {a}::DOUBLE, {b}::DOUBLE)' for k, (a, b) in enumerate(zip(EDGES, EDGES[1:], strict=False)))}) AS e(bin, low, high) GROUP BY bin, low, high",
    }
    for kind in ("union", "intersect", "except"):
        queries[f"set_{kind}"], sql[f"set_{kind}"] = set_query(kind), set_sql(kind)
    return queries, sql
