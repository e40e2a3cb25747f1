"""Target queries: scans, selections, products, join predicates, projection, aggregate; immutable."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class Select:
    """One conjunct on one attribute: alias.attr <op> value."""

    alias: str
    attribute: str
    op: str  # = <> < <= > >= in between like rlike isnull notnull
    value: object = None


@dataclass(frozen=True)
class JoinOn:
    """An equality of attributes of two aliases."""

    left: str
    left_attribute: str
    right: str
    right_attribute: str


@dataclass(frozen=True)
class Product:
    """Brings an alias together with those before it."""

    alias: str


@dataclass(frozen=True)
class Project:
    columns: tuple[tuple[str, str], ...]  # (alias, attribute)


@dataclass(frozen=True)
class Aggregate:
    kind: str  # count, sum, min, max, avg
    column: tuple[str, str] | None = None


Operator = Select | JoinOn | Product | Project | Aggregate


@dataclass(frozen=True)
class Query:
    """A target query in the builder's order: t.scan('PO').where('client_no', '=', 7).select('amount')."""

    aliases: tuple[tuple[str, str], ...] = ()  # (alias, target relation)
    selects: tuple[Select, ...] = ()
    joins: tuple[JoinOn, ...] = ()
    projection: tuple[tuple[str, str], ...] | None = None
    aggregate: Aggregate | None = None

    def scan(self, relation: str, alias: str | None = None) -> Query:
        alias = alias or relation
        if alias in dict(self.aliases):
            raise ValueError(f"alias {alias} is taken")
        return replace(self, aliases=(*self.aliases, (alias, relation)))

    def _column(self, name: str) -> tuple[str, str]:
        """'Alias.attr', or 'attr' of the last alias, as (alias, 'Relation.attr')."""
        alias, _, column = name.rpartition(".")
        alias = alias or self.aliases[-1][0]
        return alias, f"{dict(self.aliases)[alias]}.{column}"

    def where(self, column: str, op: str, value: object = None) -> Query:
        alias, attribute = self._column(column)
        value = tuple(value) if isinstance(value, list) else value
        return replace(self, selects=(*self.selects, Select(alias, attribute, op, value)))

    def join(self, left: str, right: str) -> Query:
        (a, x), (b, y) = self._column(left), self._column(right)
        return replace(self, joins=(*self.joins, JoinOn(a, x, b, y)))

    def select(self, *columns: str) -> Query:
        return replace(self, projection=tuple(map(self._column, columns)))

    def agg(self, kind: str, column: str | None = None) -> Query:
        return replace(self, aggregate=Aggregate(kind, self._column(column) if column else None))

    def count(self) -> Query:
        return self.agg("count")

    def sum(self, column: str) -> Query:
        return self.agg("sum", column)

    def attributes(self) -> dict[str, list[str]]:
        """The attributes that each alias has anywhere in the query."""
        out: dict[str, set[str]] = {a: set() for a, _ in self.aliases}
        for s in self.selects:
            out[s.alias].add(s.attribute)
        for j in self.joins:
            out[j.left].add(j.left_attribute)
            out[j.right].add(j.right_attribute)
        for alias, attribute in [*(self.projection or ()), *([self.aggregate.column] if self.aggregate and self.aggregate.column else [])]:
            out[alias].add(attribute)
        return {a: sorted(x) for a, x in out.items()}

    def operators(self) -> list[Operator]:
        """The operators to run, in the query's own order."""
        out: list[Operator] = [*self.selects, *(Product(a) for a, _ in self.aliases[1:]), *self.joins]
        if self.projection is not None:
            out.append(Project(self.projection))
        if self.aggregate is not None:
            out.append(self.aggregate)
        return out

    def runnable(self, done: frozenset) -> list[int]:
        """Numbers of the operators that may run next.

        A selection always may; a product too; a join predicate when its sides are together; a projection
        when only the aggregate is left, as it drops columns that others read; an aggregate last.
        """
        ops = self.operators()
        left = [k for k in range(len(ops)) if k not in done]
        first = self.aliases[0][0]
        together = {first, *(ops[k].alias for k in done if isinstance(ops[k], Product))}
        out = []
        for k in left:
            op = ops[k]
            if isinstance(op, Select | Product) or isinstance(op, JoinOn) and {op.left, op.right} <= together:
                out.append(k)
            elif isinstance(op, Project) and all(isinstance(ops[j], Aggregate) for j in left if j != k) or isinstance(op, Aggregate) and left == [k]:
                out.append(k)
        return out


def target() -> Query:
    return Query()
