"""The experiment workloads as sweeps: python -m polymap.experiments [e1 ... e13] [--sf DIR ...] [--csv FILE].

Each experiment gives rows (experiment, workload, parameter, method, seconds, source_ops, reps, plan_ms, value);
fields that do not apply are empty. Times are of writing the whole answer to the noop sink, and are the
least of `runs`.
"""

from __future__ import annotations

import argparse
import csv
import random
import sys
import time
from collections.abc import Iterator
from dataclasses import astuple, dataclass, fields
from decimal import Decimal

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.metrics import mean_overlap
from .operators.answers import Answer
from .operators.methods import USES, evaluate
from .plans.algebra import Query, target
from .plans.rewrite import Rep, reps_of
from .plans.trace import Trace
from .plans.workloads import WORKLOADS, selections, self_joins
from .sources.catalog import Catalog
from .sources.model import Mapping, TargetSchema, pairs_frame
from .sources.schemas import SCHEMAS, mapping_set

SIMPLE = ("per_mapping", "distinct_source", "global_plan")
SHARING = ("distinct_source", "query_sharing", "operator_sharing", "mask")
SIZES = ("/root/testdata/sf0.001", "/root/testdata/sf0.01", "/root/testdata/sf0.1")
H_SWEEP = (100, 200, 300, 400, 500)


@dataclass
class Row:
    experiment: str
    workload: str = ""
    parameter: str = ""
    method: str = ""
    seconds: float | None = None
    source_ops: int | None = None
    reps: int | None = None
    plan_ms: float | None = None
    value: float | None = None


def _sink(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


@dataclass
class Lab:
    spark: SparkSession
    sizes: tuple[str, ...]
    h: int = 100
    runs: int = 1
    budget_s: float = 2.0  # of the search for the plan with the fewest operators

    def timed(self, experiment: str, workload: str, query: Query, schema: str, method: str, folder: str | None = None, h: int | None = None, parameter: str = "", label: str = "", **options) -> Row:
        """One method on one query: planning and running, the fastest of the runs."""
        best, answer = None, None
        for _ in range(self.runs):
            begun = time.perf_counter()
            answer = evaluate(query, SCHEMAS[schema], mapping_set(schema, h or self.h), Catalog(self.spark, folder or self.sizes[-1]), method, **({"budget_s": self.budget_s} if "budget_s" in USES[method] else {}), **options)
            _sink(answer.df)
            took = time.perf_counter() - begun
            best = took if best is None else min(best, took)
        s = answer.stats
        return Row(experiment, workload, parameter, label or method, round(best, 3), s.source_ops, s.reps, round(s.plan_ms, 1))

    def named(self, experiment: str, name: str, method: str, **more) -> Row:
        make, schema = WORKLOADS[name]
        return self.timed(experiment, name, make(), schema, method, **more)


def e1(lab: Lab) -> Iterator[Row]:
    """Overlap of mappings for each target schema, and against the number of mappings."""
    for schema in "ABC":
        for h in H_SWEEP if schema == "A" else (lab.h,):
            found = mean_overlap(pairs_frame(lab.spark, mapping_set(schema, h))).first()[0]
            yield Row("e1", parameter=f"{schema} h={h}", value=round(found, 4))


def e2(lab: Lab) -> Iterator[Row]:
    """Share of query evaluation in the time of the per-mapping method: all branches without, then with their aggregation."""
    for name in WORKLOADS:
        make, schema = WORKLOADS[name]
        answer: Answer = evaluate(make(), SCHEMAS[schema], mapping_set(schema, lab.h)[:20], Catalog(lab.spark, lab.sizes[0]), "per_mapping", duplicates="keep")
        begun = time.perf_counter()
        _sink(answer.df)
        middle = time.perf_counter()
        names = answer.columns()
        _sink(answer.df.groupBy(*names).agg(F.sum("probability")))
        whole = time.perf_counter() - middle
        yield Row("e2", name, "20 mappings", "per_mapping", round(whole, 3), value=round(min(1.0, (middle - begun) / whole), 3))


def e3(lab: Lab) -> Iterator[Row]:
    """The simple methods against the size of the data."""
    for folder in lab.sizes:
        for method in SIMPLE:
            yield lab.named("e3", "w4", method, folder=folder, parameter=folder.rpartition("/")[2])


def e4(lab: Lab) -> Iterator[Row]:
    """The simple methods against the number of mappings."""
    for h in H_SWEEP:
        for method in SIMPLE:
            yield lab.named("e4", "w4", method, folder=lab.sizes[0], h=h, parameter=f"h={h}")


def e5(lab: Lab) -> Iterator[Row]:
    """All workloads under distinct source queries and the sharing methods."""
    for name in WORKLOADS:
        for method in SHARING:
            yield lab.named("e5", name, method)


def e6(lab: Lab) -> Iterator[Row]:
    """The sharing methods against the size of the data."""
    for folder in lab.sizes:
        for method in SHARING:
            yield lab.named("e6", "w4", method, folder=folder, parameter=folder.rpartition("/")[2])


def e7(lab: Lab) -> Iterator[Row]:
    """The sharing methods against the number of mappings."""
    for h in H_SWEEP:
        for method in SHARING:
            yield lab.named("e7", "w4", method, h=h, parameter=f"h={h}")


def e8(lab: Lab) -> Iterator[Row]:
    """One to five selections."""
    for n in range(1, 6):
        for method in SHARING:
            yield lab.timed("e8", "selections", selections(n), "A", method, parameter=str(n))


def e9(lab: Lab) -> Iterator[Row]:
    """One to three self-joins."""
    for n in range(1, 4):
        for method in SHARING:
            yield lab.timed("e9", "self_joins", self_joins(n), "A", method, parameter=str(n))


def skewed() -> tuple[Query, TargetSchema, list[Rep]]:
    """Ten reps over four operators whose groups are of uneven sizes; the strategies differ on it."""
    rows = "xapw xaqu xdpw yapw yasv ybpw zapu zapw zaqv zcpu".split()  # partner of each operator, a rep each
    query = target().scan("T")
    for k in range(1, 5):
        query = query.where(f"o{k}", "=", 1)
    mappings = [Mapping(i, Decimal("0.1"), {f"T.o{k + 1}": f"s.{k}{c}" for k, c in enumerate(row)}) for i, row in enumerate(rows)]
    return query, TargetSchema("skew", {f"T.o{k}": () for k in range(1, 5)}), [Rep(i, m, (i,), m.probability) for i, m in enumerate(mappings)]


def counted(query: Query, schema: TargetSchema, reps: list[Rep], strategy: str, seeds: int = 50) -> float:
    """Operators that a strategy runs, on metadata alone; the mean over seeds for the random one."""
    found = []
    for seed in range(seeds if strategy == "random" else 1):
        trace = Trace(query, schema, reps, None, strategy, seed=seed)
        trace.leaves()
        found.append(trace.stats.source_ops)
    return sum(found) / len(found)


def e10(lab: Lab) -> Iterator[Row]:
    """Strategies of operator choice: operators and times, with the plan of fewest operators beside them."""
    for name in ("w1", "w2", "w3", "w4", "w5"):
        make, schema = WORKLOADS[name]
        reps = reps_of(make(), SCHEMAS[schema], mapping_set(schema, lab.h))
        for strategy in ("random", "snf", "sef"):
            row = lab.named("e10", name, "operator_sharing", strategy=strategy, label=strategy)
            row.value = round(counted(make(), SCHEMAS[schema], reps, strategy), 2)
            yield row
    yield lab.named("e10", "w4", "global_plan")
    query, schema, reps = skewed()
    for strategy in ("random", "snf", "sef"):
        yield Row("e10", "skewed", "", strategy, reps=len(reps), value=round(counted(query, schema, reps, strategy), 2))


def e11(lab: Lab) -> Iterator[Row]:
    """Bounded top-k against the exact answer, for growing k, leaves depth first or heaviest first; value is the mass visited."""
    for name in ("w4", "w7", "w10"):
        yield lab.named("e11", name, "topk_exact", k=20, inner="operator_sharing", parameter="k=20")
        make, schema = WORKLOADS[name]
        for k, visit in ((k, visit) for k in (1, 2, 5, 10, 15, 20) for visit in ("depth", "mass")):
            begun = time.perf_counter()
            answer = evaluate(make(), SCHEMAS[schema], mapping_set(schema, lab.h), Catalog(lab.spark, lab.sizes[-1]), "topk", k=k, ties="any", visit=visit)
            _sink(answer.df)
            yield Row("e11", name, f"k={k}", f"topk/{visit}", round(time.perf_counter() - begun, 3), answer.stats.source_ops, answer.stats.reps, value=round(float(answer.stats.log[-1][1]), 6))


def e12(lab: Lab, budget_s: float = 60.0) -> Iterator[Row]:
    """The slow case of the simple way: 500 mappings, a job for each, until a time budget; value is the time projected for all."""
    make, schema = WORKLOADS["w4"]
    mappings, catalog = mapping_set(schema, 500), Catalog(lab.spark, lab.sizes[-1])
    begun, done = time.perf_counter(), 0
    order = random.Random(0).sample(mappings, len(mappings))
    while done < len(order) and time.perf_counter() - begun < budget_s:
        _sink(evaluate(make(), SCHEMAS[schema], [Mapping(1, Decimal(1), order[done].partner)], catalog, "per_mapping").df)
        done += 1
    took = time.perf_counter() - begun
    yield Row("e12", "w4", f"{done} of 500", "per_mapping", round(took, 3), value=round(took * len(order) / done, 1))
    yield lab.named("e12", "w4", "operator_sharing", h=500, parameter="h=500")
    yield lab.named("e12", "w4", "mask", h=500, parameter="h=500")


def e13(lab: Lab) -> Iterator[Row]:
    """A global plan inside query sharing; and one operator, where sharing operators only adds work."""
    for inner in ("per_mapping", "global_plan"):
        yield lab.named("e13", "w2", "query_sharing", inner=inner, label=f"query_sharing/{inner}")
    for method in ("query_sharing", "operator_sharing"):
        yield lab.timed("e13", "selections", selections(1), "A", method, parameter="1")


EXPERIMENTS = {f.__name__: f for f in (e1, e2, e3, e4, e5, e6, e7, e8, e9, e10, e11, e12, e13)}


def main(arguments: list[str]) -> None:
    parser = argparse.ArgumentParser(description=__doc__)
    parser.add_argument("names", nargs="*", choices=[*EXPERIMENTS, []], help="all without names")
    parser.add_argument("--sf", nargs="+", default=list(SIZES), help="folders of tables, smallest first; sweeps over other parameters take the last")
    parser.add_argument("--h", type=int, default=100)
    parser.add_argument("--runs", type=int, default=1)
    parser.add_argument("--csv")
    chosen = parser.parse_args(arguments)
    spark = SparkSession.builder.config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    lab = Lab(spark, tuple(chosen.sf), chosen.h, chosen.runs)
    out = open(chosen.csv, "w", newline="") if chosen.csv else sys.stdout
    writer = csv.writer(out)
    writer.writerow(f.name for f in fields(Row))
    for name in chosen.names or EXPERIMENTS:
        for row in EXPERIMENTS[name](lab):
            writer.writerow("" if x is None else x for x in astuple(row))
            out.flush()


if __name__ == "__main__":
    main(sys.argv[1:])
