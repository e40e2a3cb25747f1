"""Source relations by name: parquet folders, catalog tables, or DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

RELATIONS = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events")
FOREIGN_KEYS = {("lineitem", "orders"): ("l_orderkey", "o_orderkey"), ("lineitem", "part"): ("l_partkey", "p_partkey"), ("lineitem", "supplier"): ("l_suppkey", "s_suppkey"), ("orders", "customer"): ("o_custkey", "c_custkey"), ("customer", "nation"): ("c_nationkey", "n_nationkey"), ("supplier", "nation"): ("s_nationkey", "n_nationkey"), ("nation", "region"): ("n_regionkey", "r_regionkey")}


class Catalog:
    """Reads each relation once as a logical plan; the columns that a query needs are pruned by the optimiser."""

    def __init__(self, spark: SparkSession, folder: str | None = None, frames: dict[str, DataFrame] | None = None):
        self.spark, self.folder, self.frames = spark, folder, dict(frames or {})
        self.filled: set[str] = set()  # relations that were seen to have a row

    def frame(self, relation: str) -> DataFrame:
        if relation not in self.frames:
            if self.folder is None:
                self.frames[relation] = self.spark.table(relation)
            else:
                self.frames[relation] = self.spark.read.parquet(f"{self.folder}/{relation}.parquet")
        return self.frames[relation]

    def bytes_of(self, relation: str) -> int:
        """The optimiser's estimate of a relation's size; no job runs."""
        return int(str(self.frame(relation)._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))

    def known_rows(self, relation: str) -> bool:
        return relation in self.filled

    def note_rows(self, relation: str) -> None:
        self.filled.add(relation)
