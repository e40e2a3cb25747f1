"""Results that several source queries share, each made once.

A source query is given as blocks: sets of fragments that are already selected and joined. Blocks are
independent of each other, so the answer is made of one part for each block: its distinct output columns, its
aggregate, or only whether it has a row. Parts of equal blocks are one part, and a part that several queries
need is stored before the answer is put together. Whether blocks have rows is asked in one job for all.
"""

from __future__ import annotations

from collections import Counter
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from decimal import Decimal
from functools import reduce

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.rewrite import Fragment, SourceQuery, owner
from ..sources.catalog import Catalog
from ..sources.durable import durable
from .answers import Stats, scans_in
from .compile import WIDE, _function, _named, column_of

AT_ONCE = 4  # stored results that are made side by side


@dataclass
class Block:
    """Fragments that are joined to one frame. plain: the relation, if nothing was selected or joined."""

    fragments: frozenset[Fragment]
    frame: DataFrame
    plain: str | None = None


@dataclass
class Part:
    frame: DataFrame
    stored: bool = False


@dataclass
class Shared:
    catalog: Catalog
    stats: Stats
    hold: str = "auto"  # auto: store what is used again, in the checkpoint folder; memory: cache it; never
    wide: bool = False  # counts have 38 digits
    cached: list[DataFrame] = field(default_factory=list)
    parts: dict[tuple, Part] = field(default_factory=dict)
    asked: dict[int, Block] = field(default_factory=dict)
    queries: list[tuple[SourceQuery, list, list, Decimal]] = field(default_factory=list)
    named: list[DataFrame] = field(default_factory=list)  # frames that keys name by their id stay alive

    def store(self, frames: list[DataFrame]) -> list[DataFrame]:
        """The frames, stored; a few jobs side by side."""
        if self.hold == "never" or not frames:
            return frames
        self.stats.scans += sum(map(scans_in, frames))
        self.stats.stored += len(frames)
        if self.hold == "memory":
            out = [f.persist() for f in frames]
            self.cached += out
            return out
        with ThreadPoolExecutor(AT_ONCE) as pool:
            return list(pool.map(inheritable_thread_target(self.catalog.spark)(durable), frames))

    def add(self, sq: SourceQuery, blocks: list[Block], mass: Decimal) -> None:
        needed, tests = [], []
        for block in blocks:
            key = self._part(sq, block)
            if key is None:
                tests.append(block)
                self.asked.setdefault(id(block.frame), block)
            else:
                needed.append(key)
        self.queries.append((sq, needed, tests, mass))

    def _part(self, sq: SourceQuery, block: Block) -> tuple | None:
        """The key of the part that a query needs of a block; None if it only needs to know that there is a row."""
        names = tuple(dict.fromkeys(column_of(a, c) for _, a, c, _ in sq.outputs or () if (a, owner(c)) in block.fragments))
        if sq.aggregate:
            kind, read = sq.aggregate
            own = read >= 0 and (sq.outputs[read][1], owner(sq.outputs[read][2])) in block.fragments
            key = (id(block.frame), kind, column_of(*sq.outputs[read][1:3])) if own else (id(block.frame), "rows")
            make = lambda: block.frame.agg(_function(kind, sq.outputs[read]).alias("own")) if own else block.frame.agg(F.count("*").cast(WIDE).alias("n"))
        elif sq.outputs is None:
            key, make = (id(block.frame), "all"), lambda: block.frame.distinct()
        elif names:
            key, make = (id(block.frame), *names), lambda: block.frame.select(*names).distinct()
        else:
            return None
        if key not in self.parts:
            self.parts[key] = Part(make())
            self.named.append(block.frame)
        return key

    def _alive(self) -> set[int]:
        """The frames among those asked about that have a row, in one job; a bare relation is asked once for all queries."""
        tests = {k: b for k, b in self.asked.items() if b.plain is None or not self.catalog.known_rows(b.plain)}
        out = set(self.asked) - set(tests)
        if tests:
            order = list(tests)
            rows = reduce(DataFrame.union, [tests[k].frame.limit(1).select(F.lit(n).alias("n")) for n, k in enumerate(order)])
            self.stats.scans += scans_in(rows)
            found = {order[r["n"]] for r in rows.collect()}  # a row for each at most
            out |= found
            for k in found:
                if tests[k].plain:
                    self.catalog.note_rows(tests[k].plain)
        return out

    def branches(self) -> list[tuple[int, DataFrame, Decimal]]:
        """(number, tuples, mass) of each query; those with an empty block give none."""
        alive = self._alive() if self.asked else set()
        live = [(n, sq, needed, mass) for n, (sq, needed, tests, mass) in enumerate(self.queries) if all(id(b.frame) in alive for b in tests)]
        used = Counter(k for _, _, needed, _ in live for k in needed)
        often = [k for k, n in used.items() if n > 1 and not self.parts[k].stored]
        for k, frame in zip(often, self.store([self.parts[k].frame for k in often]), strict=True):
            self.parts[k] = Part(frame, True)
        return [(n, self._answer(sq, needed), mass) for n, sq, needed, mass in live]

    def _answer(self, sq: SourceQuery, needed: list[tuple]) -> DataFrame:
        frames = [self.parts[k].frame for k in needed]
        if not sq.aggregate:
            whole = reduce(DataFrame.crossJoin, frames)
            return _named(sq, whole).distinct() if sq.outputs else whole
        kind = sq.aggregate[0]
        counts, own = [], None
        for k, frame in zip(needed, frames, strict=True):
            if k[1] == "rows":
                counts.append(frame.withColumnRenamed("n", f"n{len(counts)}"))
            else:
                own = frame
        rows = reduce(DataFrame.crossJoin, [*([own] if own is not None else []), *counts])
        times = reduce(lambda a, b: (a * b).cast(WIDE), (F.col(f"n{k}") for k in range(len(counts))), F.lit(1).cast(WIDE))
        if own is None:
            return rows.select(times.cast(WIDE if self.wide else "bigint").alias("value"))
        if kind == "count":
            return rows.select((F.col("own") * times).cast(WIDE if self.wide else "bigint").alias("value"))
        value = (F.col("own") * times).cast("decimal(38,2)") if kind == "sum" else F.col("own")
        return rows.select(F.when(times > 0, value).alias("value"))

    def release(self) -> None:
        for frame in self.cached:
            frame.unpersist()
        self.cached.clear()
