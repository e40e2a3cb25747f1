"""Answers of a target query over windows of a stream.

The query has one target relation, and the stream covers it in each mapping. Each row then decides by itself for
which groups of mappings it gives a tuple, so the stream is read once whatever their number. Windows keep the
groups as bits (counts for COUNT), not probabilities: new probabilities weigh old windows without a replay.

Defined cases: mappings without a partner for an attribute give nothing; rows without a time are left out; rows
later than the watermark are dropped on a stream (a batch has no watermark); a window without a tuple is not there,
but a count has its zeros in each window in which some group counts a row.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.compile import MASS, predicate
from ..plans.algebra import Query
from ..plans.rewrite import Rep, reps_of, rewrite
from ..sources.model import Mapping, TargetSchema

WORD = 62  # groups in one mask column
EPOCH = "TIMESTAMP_NTZ'1970-01-01 00:00:00'"


def instant(events: DataFrame, time: str) -> Column:
    """The event time as watermarks need it; a time without a zone counts as UTC, whatever the session's zone."""
    if events.schema[time].dataType.typeName() != "timestamp_ntz":
        return F.col(time)
    return F.expr(f"TIMESTAMP_LTZ'1970-01-01 00:00:00Z' + (`{time}` - {EPOCH})")


def zoneless(column: str) -> Column:
    return F.expr(f"{EPOCH} + make_dt_interval(0, 0, 0, CAST(unix_micros({column}) AS DECIMAL(18,0)) / 1000000)")


class StreamQuery:
    """A target query compiled for windows over one streaming relation; groups are fixed when it is made."""

    def __init__(self, query: Query, schema: TargetSchema, mappings: list[Mapping], relation: str, time: str, width: str = "7 days", slide: str | None = None, gap: str | None = None, late: str = "1 day"):
        if len(query.aliases) != 1 or query.joins:
            raise ValueError("a streamed query has one target relation")
        if query.aggregate and (query.aggregate.kind != "count" or query.aggregate.column):
            raise ValueError("COUNT is the only aggregate over a stream")
        if not query.aggregate and not query.projection:
            raise ValueError("a streamed query projects or counts")
        self.query, self.time, self.width, self.slide, self.gap, self.late = query, time, width, slide, gap, late
        self.reps: list[Rep] = []
        self.sources = []
        for rep in reps_of(query, schema, mappings):
            sq = rewrite(query, schema, rep.mapping)
            if sq.open:
                continue
            if {r for _, relations in sq.covers for r in relations} != {relation}:
                raise ValueError(f"mapping {rep.mapping.id} needs more than {relation}")
            self.reps.append(rep)
            self.sources.append(sq)
        if not self.reps:
            raise ValueError("no mapping has partners for all attributes")
        self.names = [] if query.aggregate else [name for name, *_ in self.sources[0].outputs]

    def _holds(self, events: DataFrame, sq) -> Column:
        tests = [predicate(F.col(c.split(".")[1]), events.schema[c.split(".")[1]].dataType, op, value) for _, c, op, value in sq.selects]
        return F.coalesce(reduce(Column.__and__, tests, F.lit(True)), F.lit(False))

    def _outputs(self, sq) -> list[Column]:
        return [F.col(c.split(".")[1]).cast(kind).alias(name) for name, _, c, kind in sq.outputs or ()]

    def _window(self) -> Column:
        at = F.col("at")
        if self.gap:
            return F.session_window(at, self.gap)
        return F.window(at, self.width, self.slide) if self.slide else F.window(at, self.width)

    def windows(self, events: DataFrame) -> DataFrame:
        """Windows of a stream or a batch, with tuples and masks; with a count for each group; or, of sessions, with group numbers."""
        holds = [self._holds(events, sq) for sq in self.sources]
        if self.gap:  # sessions are of one group's rows alone, so each group has its own
            options = [F.when(h, F.struct(*self._outputs(sq), F.lit(k).alias("rep"))) for k, (sq, h) in enumerate(zip(self.sources, holds, strict=True))]
            kept = events.select(instant(events, self.time).alias("at"), F.inline(F.filter(F.array(*options), lambda x: x.isNotNull())))
            found = kept.where("at IS NOT NULL").withWatermark("at", self.late).groupBy(self._window().alias("w"), *self.names, "rep").agg(F.count("*").alias("value"))
        elif self.query.aggregate:
            kept = events.select(instant(events, self.time).alias("at"), *(h.alias(f"holds{k}") for k, h in enumerate(holds))).where(reduce(Column.__or__, (F.col(f"holds{k}") for k in range(len(holds)))))
            found = kept.where("at IS NOT NULL").withWatermark("at", self.late).groupBy(self._window().alias("w")).agg(*(F.count_if(F.col(f"holds{k}")).alias(f"count{k}") for k in range(len(holds))))
        else:
            words = range(-(-len(self.reps) // WORD))
            options = []
            for k, (sq, h) in enumerate(zip(self.sources, holds, strict=True)):
                masks = [F.lit(1 << k % WORD if w == k // WORD else 0).cast("bigint").alias(f"mask{w}") for w in words]
                options.append(F.when(h, F.struct(*self._outputs(sq), *masks)))
            kept = events.select(instant(events, self.time).alias("at"), F.inline(F.filter(F.array(*options), lambda x: x.isNotNull())))
            found = kept.where("at IS NOT NULL").withWatermark("at", self.late).groupBy(self._window().alias("w"), *self.names).agg(*(F.bit_or(f"mask{w}").alias(f"mask{w}") for w in words))
        rest = [c for c in found.columns if c != "w"]
        shown = zoneless if events.schema[self.time].dataType.typeName() == "timestamp_ntz" else F.col
        return found.select(shown("w.start").alias("window_start"), shown("w.end").alias("window_end"), *rest)

    def weighed(self, windows: DataFrame, masses: dict[int, object] | None = None) -> DataFrame:
        """Probabilities of the tuples (or counts) of each window; masses: other probabilities, by mapping id."""
        weight = [r.probability if masses is None else sum(masses.get(i, 0) for i in r.members) for r in self.reps]
        lit = lambda p: F.lit(str(p)).cast(MASS)
        if self.gap:
            tuples = ["value"] if self.query.aggregate else self.names
            of_rep = F.element_at(F.array(*map(lit, weight)), F.col("rep") + 1)
            return windows.withColumn("mass", of_rep).groupBy("window_start", "window_end", *tuples).agg(F.sum("mass").cast(MASS).alias("probability"))
        if self.query.aggregate:
            counts = F.array(*(F.struct(F.col(f"count{k}").alias("value"), lit(p).alias("mass")) for k, p in enumerate(weight)))
            return windows.select("window_start", "window_end", F.inline(counts)).groupBy("window_start", "window_end", "value").agg(F.sum("mass").cast(MASS).alias("probability"))
        bits = (F.when(F.col(f"mask{k // WORD}").bitwiseAND(F.lit(1 << k % WORD).cast("bigint")) != 0, lit(p)).otherwise(lit(0)) for k, p in enumerate(weight))
        return windows.select("window_start", "window_end", *self.names, reduce(Column.__add__, bits).cast(MASS).alias("probability"))

    def start(self, stream: DataFrame, checkpoint: str, sink: Callable[[DataFrame, int], None], mode: str = "update"):
        """Run over a stream; each batch's weighed windows go to the sink. append: only closed windows, the one way for sessions."""
        return self.windows(stream).writeStream.outputMode(mode).option("checkpointLocation", checkpoint).foreachBatch(lambda df, n: sink(self.weighed(df), n))


def shared_folder(spark: SparkSession) -> str:
    """The folder that all machines share; only a local master gets one of its own where none is named."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
    return tempfile.mkdtemp(prefix="polymap-stream-")


def replay(compiled: StreamQuery, spark: SparkSession, path: str) -> DataFrame:
    """Stream the files of a path to their end, keep the windows as a table in the shared folder, and weigh them."""
    run = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    stream = spark.readStream.schema(spark.read.parquet(path).schema).parquet(f"{path}*")
    kept = compiled.windows(stream).writeStream.outputMode("complete").option("checkpointLocation", f"{run}/state")
    kept.foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(f"{run}/windows")).trigger(availableNow=True).start().awaitTermination()
    return compiled.weighed(spark.read.parquet(f"{run}/windows"))
