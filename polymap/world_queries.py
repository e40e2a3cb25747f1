"""Queries whose target side is a DataFrame program, answers over streams, and SQL functions; and their reference SQL."""

from __future__ import annotations

import json
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .functions.sql_functions import register
from .operators.worlds import read, worlds
from .plans import oracle
from .plans.algebra import Query, target
from .plans.explain import explain, rows_read
from .plans.workloads import WORKLOADS
from .sources.catalog import FOREIGN_KEYS, Catalog
from .sources.schemas import SCHEMAS, mapping_set
from .streaming.answers import StreamQuery, replay

H = 100
Run = Callable[[SparkSession, str], DataFrame]


def _top_prices(f: dict[str, DataFrame]) -> DataFrame:
    ranked = f["i"].where("item_num <= 20").withColumn("place", F.rank().over(W.partitionBy("item_num").orderBy(F.desc("price"))).cast("bigint"))
    return ranked.where("place <= 2")


def _measures(f: dict[str, DataFrame]) -> DataFrame:
    mean = F.sum(F.col("quantity").cast("decimal(18,2)")).cast("double") / F.count("*")
    return f["i"].agg(F.count_distinct("item_num").alias("n_items"), F.min("quantity").alias("least"), F.max("quantity").alias("most"), F.percentile("quantity", F.lit(0.5)).alias("middle"), mean.alias("mean"))


#: name -> (schema, what is read, program, the same in SQL over tables named as the aliases)
PROGRAMS: dict[str, tuple] = {
    "computed_column": ("C", read(i=("Item", "item_num price quantity")), lambda f: f["i"].where("item_num <= 3").selectExpr("item_num", "price * quantity AS cost"), "SELECT DISTINCT item_num, price * quantity AS cost FROM i WHERE item_num <= 3"),
    "window_rank": ("C", read(i=("Item", "item_num price")), _top_prices, "SELECT DISTINCT * FROM (SELECT item_num, price, rank() OVER (PARTITION BY item_num ORDER BY price DESC) AS place FROM i WHERE item_num <= 20) WHERE place <= 2"),
    "left_outer": ("C", read(p=("PO", "client_no order_num"), q=("PO", "order_num amount")), lambda f: f["p"].where("client_no <= 5").join(f["q"].where("amount > 200000"), F.col("p.order_num") == F.col("q.order_num"), "left").select("p.client_no", "p.order_num", "q.amount"), "SELECT DISTINCT p.client_no, p.order_num, q.amount FROM p LEFT JOIN q ON p.order_num = q.order_num AND q.amount > 200000 WHERE p.client_no <= 5"),
    "full_outer": ("C", read(i=("Item", "item_num"), v=("Item", "vendor_no")), lambda f: f["i"].where("item_num <= 5").distinct().join(f["v"].where("vendor_no BETWEEN 3 AND 9").distinct(), F.col("i.item_num") == F.col("v.vendor_no"), "full").select("i.item_num", "v.vendor_no"), "SELECT DISTINCT a.item_num, b.vendor_no FROM (SELECT DISTINCT item_num FROM i WHERE item_num <= 5) a FULL JOIN (SELECT DISTINCT vendor_no FROM v WHERE vendor_no BETWEEN 3 AND 9) b ON a.item_num = b.vendor_no"),
    "exists_subquery": ("C", read(p=("PO", "client_no"), q=("PO", "client_no amount")), lambda f: f["p"].join(f["q"].where("amount > 300000"), F.col("p.client_no") == F.col("q.client_no"), "left_semi"), "SELECT DISTINCT client_no FROM p WHERE EXISTS (SELECT 1 FROM q WHERE q.client_no = p.client_no AND amount > 300000)"),
    "not_exists_subquery": ("C", read(p=("PO", "client_no"), q=("PO", "client_no amount")), lambda f: f["p"].join(f["q"].where("amount > 100000"), F.col("p.client_no") == F.col("q.client_no"), "left_anti"), "SELECT DISTINCT client_no FROM p WHERE NOT EXISTS (SELECT 1 FROM q WHERE q.client_no = p.client_no AND amount > 100000)"),
    "theta_join": ("C", read(a=("PO", "client_no order_num amount"), b=("PO", "client_no order_num amount")), lambda f: f["a"].where("client_no <= 10").join(f["b"], (F.col("a.client_no") == F.col("b.client_no")) & (F.col("a.amount") < F.col("b.amount"))).select(F.col("a.order_num").alias("lower"), F.col("b.order_num").alias("higher")), "SELECT DISTINCT a.order_num AS lower, b.order_num AS higher FROM a JOIN b ON a.client_no = b.client_no AND a.amount < b.amount WHERE a.client_no <= 10"),
    "or_not_predicate": ("C", read(i=("Item", "item_num quantity vendor_no")), lambda f: f["i"].where("(quantity = 50 OR item_num = vendor_no) AND NOT vendor_no > 5"), "SELECT DISTINCT item_num, quantity, vendor_no FROM i WHERE (quantity = 50 OR item_num = vendor_no) AND NOT vendor_no > 5"),
    "measures": ("C", read(i=("Item", "quantity item_num")), _measures, "SELECT count(DISTINCT item_num) AS n_items, min(quantity) AS least, max(quantity) AS most, quantile_cont(quantity, 0.5) AS middle, CAST(sum(CAST(quantity AS DECIMAL(18,2))) AS DOUBLE) / count(*) AS mean FROM i"),
    "ordered_limit": ("A", read(p=("PO", "order_num amount")), lambda f: f["p"].distinct().orderBy(F.desc("amount"), "order_num").limit(5), "SELECT * FROM (SELECT DISTINCT order_num, amount FROM p) ORDER BY amount DESC, order_num LIMIT 5"),
}


def program(name: str) -> Run:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        schema, reading, what, _ = PROGRAMS[name]
        return worlds(what, reading, SCHEMAS[schema], mapping_set(schema, H), Catalog(spark, sf_dir)).rounded()

    return run


def program_sql(name: str) -> str:
    """Straight from the definition: the target relations of each mapping as tables, and the program's SQL over them."""
    schema, reading, _, text = PROGRAMS[name]
    masses: dict[str, object] = {}
    for m in mapping_set(schema, H):
        if any(t not in m.partner for _, t in reading.projection):
            continue
        tables = []
        for alias, _ in reading.aliases:
            mine = [t for a, t in reading.projection if a == alias]
            cover = sorted({m.partner[t].split(".")[0] for t in mine})
            keys = [f"{r}.{x} = {s}.{y}" for (r, s), (x, y) in FOREIGN_KEYS.items() if r in cover and s in cover]
            columns = ", ".join(f"CAST({m.partner[t]} AS {oracle.DUCK[SCHEMAS[schema].type_of(t)]}) AS {t.split('.')[1]}" for t in mine)
            tables.append(f"{alias} AS (SELECT {columns} FROM {', '.join(cover)}{' WHERE ' + ' AND '.join(keys) if keys else ''})")
        whole = f"WITH {', '.join(tables)} {text}"
        masses[whole] = masses.get(whole, 0) + m.probability
    rows = " UNION ALL ".join(f"SELECT *, CAST('{p}' AS DECIMAL(20,10)) AS probability_p FROM ({whole})" for whole, p in masses.items())
    return f"SELECT * EXCLUDE (probability_p), round(CAST(sum(probability_p) AS DOUBLE), 9) AS probability FROM ({rows}) GROUP BY ALL"


EVENTS = target().scan("Event").where("kind", "in", ["error", "click"]).where("user_no", "<=", 30).select("user_no", "kind")
COUNTED = target().scan("Event").where("kind", "in", ["error", "click"]).where("user_no", "<=", 120).count()
#: name -> (query, how its windows are)
STREAMS: dict[str, tuple[Query, dict[str, str]]] = {"tumbling": (EVENTS, {"width": "7 days"}), "sliding": (EVENTS, {"width": "2 days", "slide": "1 day"}), "session": (EVENTS, {"gap": "36 hours"}), "count": (COUNTED, {"width": "7 days"})}


def streamed(name: str) -> Run:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        query, windows = STREAMS[name]
        compiled = StreamQuery(query, SCHEMAS["E"], mapping_set("E", H), "events", "ts", **windows)
        return replay(compiled, spark, f"{sf_dir}/events.parquet").withColumn("probability", F.round(F.col("probability").cast("double"), 9))

    return run


def streamed_sql(name: str) -> str:
    query, _ = STREAMS[name]
    ms = [m for m in mapping_set("E", H) if all(t in m.partner for x in query.attributes().values() for t in x)]
    parts = []
    for m in ms:
        at = lambda t: m.partner[t].split(".")[1]  # noqa: B023, E731
        tests = " AND ".join(["ts IS NOT NULL", *(oracle._test(at(s.attribute), s.op, s.value) for s in query.selects)])
        columns = ", ".join(f"CAST({at(t)} AS {oracle.DUCK[SCHEMAS['E'].type_of(t)]}) AS {t.split('.')[1]}" for _, t in query.projection or ())
        parts.append(f"SELECT {m.id} AS id, CAST('{m.probability}' AS DECIMAL(20,10)) AS p, ts{', ' + columns if columns else ''} FROM events WHERE {tests}")
    rows = " UNION ALL ".join(parts)
    names = ", ".join(t.split(".")[1] for _, t in query.projection or ())
    week = "time_bucket(INTERVAL '7 days', ts, TIMESTAMP '1970-01-01')"
    if name == "count":
        every = f"SELECT id, p, w FROM (VALUES {', '.join(f'''({m.id}, CAST('{m.probability}' AS DECIMAL(20,10)))''' for m in ms)}) AS m(id, p) CROSS JOIN (SELECT DISTINCT {week} AS w FROM ({rows}))"
        counts = f"SELECT w, p, coalesce(n, 0) AS value FROM ({every}) LEFT JOIN (SELECT id, {week} AS w, count(*) AS n FROM ({rows}) GROUP BY ALL) USING (id, w)"
        return f"SELECT w AS window_start, w + INTERVAL '7 days' AS window_end, value, round(CAST(sum(p) AS DOUBLE), 9) AS probability FROM ({counts}) GROUP BY ALL"
    if name == "session":
        marked = f"SELECT *, coalesce(ts - lag(ts) OVER (PARTITION BY id, {names} ORDER BY ts) > INTERVAL '36 hours', true) AS fresh FROM ({rows})"
        numbered = f"SELECT *, sum(CAST(fresh AS INTEGER)) OVER (PARTITION BY id, {names} ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM ({marked})"
        inside = f"SELECT id, p, {names}, min(ts) AS window_start, max(ts) + INTERVAL '36 hours' AS window_end FROM ({numbered}) GROUP BY id, p, s, {names}"
    else:
        start, width, offsets = (week, "7 days", "0") if name == "tumbling" else ("time_bucket(INTERVAL '1 day', ts, TIMESTAMP '1970-01-01')", "2 days", "0), (1")
        inside = f"SELECT DISTINCT id, p, {names}, {start} - back * INTERVAL '1 day' AS window_start, {start} - back * INTERVAL '1 day' + INTERVAL '{width}' AS window_end FROM ({rows}) CROSS JOIN (VALUES ({offsets})) AS o(back)"
    return f"SELECT window_start, window_end, {names}, round(CAST(sum(p) AS DOUBLE), 9) AS probability FROM ({inside}) GROUP BY ALL"


def mappings_by_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    register(spark)
    scores = json.dumps({t: options for t, options in SCHEMAS["C"].candidates.items()})
    return spark.sql("SELECT mapping_id, CAST(probability AS DOUBLE) AS probability, source, target FROM best_mappings(:scores, 20)", {"scores": scores})


def explained(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The groups and the states of operator sharing of each workload as text, and the source rows that each group reads."""
    rows, catalog = [], Catalog(spark, sf_dir)
    for name, (make, schema) in WORKLOADS.items():
        for level in ("groups", "trace"):
            rows.append((name, level, explain(make(), SCHEMAS[schema], mapping_set(schema, H), level)))
    counts = [rows_read(make(), SCHEMAS[schema], mapping_set(schema, H), catalog).select(F.lit(name).alias("workload"), F.lit("rows").alias("level"), "text") for name, (make, schema) in WORKLOADS.items()]
    return reduce(DataFrame.unionByName, counts, spark.createDataFrame(rows, "workload string, level string, text string"))


def registered() -> tuple[dict[str, Run], dict[str, str]]:
    queries = {f"world_{n}": program(n) for n in PROGRAMS} | {f"stream_{n}": streamed(n) for n in STREAMS} | {"udtf_best_mappings": mappings_by_sql, "explain": explained}
    sql = {f"world_{n}": program_sql(n) for n in PROGRAMS} | {f"stream_{n}": streamed_sql(n) for n in STREAMS}
    sql["udtf_best_mappings"] = f"SELECT mapping_id, CAST(probability AS DOUBLE) AS probability, source, target FROM {oracle.pairs_values(mapping_set('C', 20))}"
    return queries, sql
