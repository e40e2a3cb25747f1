"""Operator sharing: states are split by one operator after another, so that mappings share operators.

A state is a set of reps for which all operators run so far became the same source operators. It owns their
results: blocks of joined fragments, cut to the columns that its reps still read. Running an operator splits
the reps by what it becomes and runs it on these results, once for each part. A state whose next operator
splits it stores the results that its children start from, so that nothing below runs a shared operator
again, and is asked whether they are empty, with one job for all states of a level; an empty state ends.
"""

from __future__ import annotations

import random
from dataclasses import dataclass, field
from decimal import Decimal
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.answers import Stats, scans_in
from ..operators.compile import column_of, filtered, scan
from ..operators.shared import Block, Shared
from ..sources.catalog import Catalog
from ..sources.model import NO_PARTNER, TargetSchema
from .algebra import Aggregate, JoinOn, Product, Project, Query, Select
from .choose import pick
from .rewrite import Fragment, Rep, SourceQuery, operator_label, owner, partition, rewrite


@dataclass
class State:
    id: int
    reps: list[Rep]
    done: frozenset = frozenset()
    blocks: tuple[Block, ...] = ()  # what the operators run so far gave
    new: frozenset = frozenset()  # ids of the frames that are not stored yet
    depth: int = 0
    last: str = ""
    choice: int = -1

    @property
    def mass(self):
        return sum(r.probability for r in self.reps)

    def block(self, fragment: Fragment) -> Block | None:
        return next((b for b in self.blocks if fragment in b.fragments), None)


class Trace:
    """Walks the states of a query. catalog=None counts operators on metadata alone, with no data pruning."""

    def __init__(self, query: Query, schema: TargetSchema, reps: list[Rep], catalog: Catalog | None, strategy: str = "sef", weight: str = "reps", seed: int = 0, scope: str = "alias", probe: bool = True, hold: str = "auto"):
        self.query, self.schema, self.catalog, self.scope = query, schema, catalog, scope
        self.strategy, self.weight, self.rng = strategy, weight, random.Random(seed)
        self.probing, self.ops = probe and catalog is not None, query.operators()
        self.stats = Stats(reps=len(reps), states=1)
        self.shared = Shared(catalog, self.stats, hold)
        self.scans: dict[Fragment, Block] = {}
        self.root = State(0, reps)

    def groups(self, state: State, k: int) -> list[list[Rep]]:
        labels = {r.mapping.id: r for r in state.reps}
        found = partition([r.mapping for r in state.reps], lambda m: operator_label(self.query, self.schema, self.ops[k], m, self.scope))
        return [[labels[m.id] for m in g] for g in found]

    def finished(self, state: State) -> bool:
        return len(state.done) == len(self.ops)

    def choose(self, state: State) -> int:
        """The operator to run next, chosen once for a state."""
        if state.choice < 0:
            state.choice = pick(self.query.runnable(state.done), lambda k: self.groups(state, k), self.strategy, self.weight, self.rng, lambda k: self._bytes(state, k))
        return state.choice

    def splits(self, state: State) -> bool:
        """Whether the results of a state are read more than once: one of the operators to come has several groups."""
        return len(state.reps) > 1 and any(len(self.groups(state, k)) > 1 for k in range(len(self.ops)) if k not in state.done)

    def expand(self, state: State) -> list[State]:
        """Children of a state under its chosen operator; those with no partner for it are pruned at once."""
        choice = self.choose(state)
        out = []
        for g in self.groups(state, choice):
            child = State(self.stats.states, g, state.done | {choice}, state.blocks, state.new, state.depth + 1)
            self.stats.states += 1
            child.last = f"{type(self.ops[choice]).__name__.lower()} {choice}"
            if NO_PARTNER in operator_label(self.query, self.schema, self.ops[choice], g[0].mapping, self.scope):
                self.stats.pruned += 1
                self._log(child, state, False)
                continue
            self.stats.source_ops += 1
            if self.catalog is not None:
                self._run(child, self.ops[choice])
            self._log(child, state, True)
            out.append(child)
        return out

    def _log(self, child: State, parent: State, present: bool) -> None:
        self.stats.log.append((child.id, parent.id, child.depth, child.last, [m for r in child.reps for m in r.members], child.mass, present, self.stats.source_ops))

    def _bytes(self, state: State, k: int) -> float:
        op, m = self.ops[k], state.reps[0].mapping
        if isinstance(op, Select) and op.attribute in m.partner and self.catalog is not None:
            return float(self.catalog.bytes_of(owner(m.partner[op.attribute])))
        return 1.0

    def source(self, state: State) -> SourceQuery:
        return rewrite(self.query, self.schema, state.reps[0].mapping, self.scope)

    def scanned(self, fragment: Fragment) -> Block:
        """A relation as it is; the same block whoever reads it."""
        if fragment not in self.scans:
            self.scans[fragment] = Block(frozenset({fragment}), scan(self.catalog, fragment), fragment[1])
        return self.scans[fragment]

    def _needed(self, state: State) -> set[str] | None:
        """Columns that some rep of a state still reads; None for all (the answer is of source tuples)."""
        if self.query.projection is None and self.query.aggregate is None:
            return None
        out = set()
        for rep in state.reps:
            partner = rep.mapping.partner
            read = [(op.alias, op.attribute) for k, op in enumerate(self.ops) if k not in state.done and isinstance(op, Select)]
            read += [x for k, op in enumerate(self.ops) if k not in state.done and isinstance(op, JoinOn) for x in ((op.left, op.left_attribute), (op.right, op.right_attribute))]
            read += [*(self.query.projection or ()), *([self.query.aggregate.column] if self.query.aggregate and self.query.aggregate.column else [])]
            out |= {column_of(a, partner[t]) for a, t in read if t in partner}
        return out

    def _cut(self, state: State, frame: DataFrame) -> DataFrame:
        needed = self._needed(state)
        if needed is None or set(frame.columns) <= needed:
            return frame
        kept = [c for c in frame.columns if c in needed]
        if kept:
            return frame.select(*kept)
        # What is left to ask is how many rows there are, or only whether there is one.
        return (frame if self.query.aggregate else frame.limit(1)).select(F.lit(1).alias("has_row"))

    def _replace(self, state: State, old: list[Block], fragments: frozenset, frame: DataFrame) -> None:
        block = Block(fragments, self._cut(state, frame))
        state.blocks = (*(b for b in state.blocks if b not in old), block)
        state.new = state.new | {id(block.frame)}

    def _run(self, child: State, op) -> None:
        """Run an operator on the results of a child: on a block, on two blocks, or on relations that it brings in."""
        partner = child.reps[0].mapping.partner

        def block(fragment: Fragment) -> Block:
            return child.block(fragment) or self.scanned(fragment)

        match op:
            case Select():
                source = partner[op.attribute]
                here = block((op.alias, owner(source)))
                self._replace(child, [here], here.fragments, filtered(here.frame, [(op.alias, source, op.op, op.value)]))
            case JoinOn():
                left, right = block((op.left, owner(partner[op.left_attribute]))), block((op.right, owner(partner[op.right_attribute])))
                x, y = column_of(op.left, partner[op.left_attribute]), column_of(op.right, partner[op.right_attribute])
                if left is right:
                    self._replace(child, [left], left.fragments, left.frame.where(F.col(x) == F.col(y)))
                    return
                self._replace(child, [left, right], left.fragments | right.fragments, self._join(child, left.frame, right.frame, x, y))

    def _join(self, state: State, left: DataFrame, right: DataFrame, x: str, y: str) -> DataFrame:
        """A join, as a semi-join if the answer is a set and a side has no column that is read any more."""
        needed, on = self._needed(state), F.col(x) == F.col(y)
        if needed is not None and not self.query.aggregate:
            if not needed & set(right.columns):
                return left.join(right.select(y), on, "left_semi")
            if not needed & set(left.columns):
                return right.join(left.select(x), on, "left_semi")
        return left.join(right, on)

    def store(self, states: list[State]) -> None:
        """Store the new results of states that split further on; equal frames once."""
        splitting = [s for s in states if not self.finished(s) and self.splits(s)]
        frames = {id(b.frame): b.frame for s in splitting for b in s.blocks if id(b.frame) in s.new and b.plain is None}
        stored = dict(zip(frames, self.shared.store(list(frames.values())), strict=True))
        for s in splitting:
            s.blocks = tuple(Block(b.fragments, stored[id(b.frame)]) if id(b.frame) in stored else b for b in s.blocks)
            s.new = frozenset()

    def nonempty(self, states: list[State]) -> list[State]:
        """States with their results stored where they split, without those whose stored results have no row.

        One job asks for all of them. Emptiness stops below an aggregate, where nothing counts as well.
        """
        if self.catalog is None:
            return states
        before = {s.id: s.new for s in states}
        self.store(states)
        asked = {} if not self.probing or self.query.aggregate else {s.id: [b.frame for b in s.blocks if b.plain is None] for s in states if before[s.id] and not s.new}
        frames = {id(f): f for fs in asked.values() for f in fs}
        if not frames:
            return states
        rows = reduce(DataFrame.union, [f.limit(1).select(F.lit(n).alias("n")) for n, f in enumerate(frames.values())])
        self.stats.scans += scans_in(rows)
        alive = {list(frames)[r["n"]] for r in rows.collect()}  # a row for each state at most
        out = [s for s in states if all(id(f) in alive for f in asked.get(s.id, []))]
        self.stats.pruned += len(states) - len(out)
        return out

    def leaves(self) -> list[State]:
        """All leaves, level by level."""
        frontier, out = [self.root], []
        while frontier:
            self.stats.peak_states = max(self.stats.peak_states, len(frontier))
            out += [s for s in frontier if self.finished(s)]
            frontier = self.nonempty([c for s in frontier if not self.finished(s) for c in self.expand(s)])
        self.stats.leaves = len(out)
        return sorted(out, key=lambda s: s.reps[0].id)

    def walk(self, visit: str = "depth"):
        """Leaves one after another: depth first, or the heaviest state first. Yields (leaf or None, mass)."""
        stack = [self.root]
        while stack:
            self.stats.peak_states = max(self.stats.peak_states, len(stack))
            at = len(stack) - 1 if visit == "depth" else max(range(len(stack)), key=lambda k: (stack[k].mass, -stack[k].id))
            state = stack.pop(at)
            if self.finished(state):
                self.stats.leaves += 1
                yield state, state.mass
                continue
            alive = self.nonempty(self.expand(state))
            gone = state.mass - sum(s.mass for s in alive)
            if gone:
                yield None, gone
            stack.extend(reversed(alive))

    def blocks_of(self, leaf: State) -> list[Block]:
        """The blocks of a leaf, with the relations of its covers that no operator read."""
        missing = [f for f in self.source(leaf).fragments() if leaf.block(f) is None]
        return [*leaf.blocks, *map(self.scanned, missing)]

    def answers(self, leaves: list[State]) -> list[tuple[int, DataFrame, Decimal]]:
        """(number, tuples, mass) of the leaves that are not empty; parts that several of them need are made once."""
        self.shared.queries.clear()
        self.shared.asked.clear()
        for leaf in leaves:
            self.shared.add(self.source(leaf), self.blocks_of(leaf), leaf.mass)
        return self.shared.branches()
