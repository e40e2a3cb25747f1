"""Reference SQL straight from the definition: one SELECT for every mapping, added up. Shares no code with the evaluators."""

from __future__ import annotations

from collections.abc import Iterable

from ..sources.model import Mapping, TargetSchema
from .algebra import Query

DUCK = {"bigint": "BIGINT", "int": "INTEGER", "double": "DOUBLE", "string": "VARCHAR", "timestamp": "TIMESTAMP"}


def _value(v: object) -> str:
    return "'" + v.replace("'", "''") + "'" if isinstance(v, str) else str(v)


def _test(column: str, op: str, value: object) -> str:
    if op == "in":
        return f"{column} IN ({', '.join(map(_value, value))})"
    return f"{column} {op} {_value(value)}"


def mapping_sql(query: Query, schema: TargetSchema, mapping: Mapping) -> str | None:
    """The source query of one mapping, or None if an attribute has no partner."""
    partner, tables, tests = mapping.partner, {}, []
    named = query.attributes()
    for alias, relation in query.aliases:
        attributes = named[alias] or [a for a in schema.candidates if a.startswith(relation + ".")]
        if named[alias] and any(a not in partner for a in attributes):
            return None
        for a in attributes:
            if a in partner:
                table = partner[a].split(".")[0]
                tables[f"{alias}_{table}"] = table

    def at(alias: str, attribute: str) -> str:
        table, column = partner[attribute].split(".")
        return f"{alias}_{table}.{column}"

    for s in query.selects:
        tests.append(({at(s.alias, s.attribute).split(".")[0]}, _test(at(s.alias, s.attribute), s.op, s.value)))
    for j in query.joins:
        a, b = at(j.left, j.left_attribute), at(j.right, j.right_attribute)
        tests.append(({a.split(".")[0], b.split(".")[0]}, f"{a} = {b}"))
    outputs = [at(a, t) for a, t in query.projection or ()]
    if query.aggregate and query.aggregate.column:
        outputs.append(at(*query.aggregate.column))
    read = {o.split(".")[0] for o in outputs}

    def reach(start: set[str]) -> set[str]:
        while True:
            more = set(start).union(*(x for x, _ in tests if x & start))
            if more == start:
                return start
            start = more

    def body(names: Iterable[str]) -> str:
        names = sorted(names)
        conditions = [c for x, c in tests if x <= set(names)]
        return f"FROM {', '.join(f'{tables[n]} AS {n}' for n in names)}" + (f" WHERE {' AND '.join(conditions)}" if conditions else "")

    main = reach(read) if read else set()
    rest, blocks = set(tables) - main, []
    while rest:
        block = reach({min(rest)})
        blocks.append(block)
        rest -= block
    if query.aggregate:
        counts = [f"(SELECT count(*) {body(b)})" for b in blocks]
        if not query.aggregate.column:
            return "SELECT CAST(" + " * ".join([*counts, "1"]) + " AS BIGINT) AS value"
        total = f"(SELECT sum(CAST({outputs[-1]} AS DECIMAL(18,2))) {body(main)})"
        product = " * ".join([*(f"CAST({c} AS DECIMAL(12,0))" for c in counts), "CAST(1 AS DECIMAL(12,0))"]) if counts else "1"
        return f"SELECT CASE WHEN {product} > 0 THEN {total} * CAST({product} AS BIGINT) END AS value"
    names = [t.split(".")[1] for _, t in query.projection]
    columns = ", ".join(f"CAST({o} AS {DUCK[schema.type_of(t)]}) AS {n}" for o, n, (_, t) in zip(outputs, names, query.projection, strict=True))
    exists = [f"EXISTS (SELECT 1 {body(b)})" for b in blocks]
    text = body(main)
    if exists:
        text += (" AND " if " WHERE " in text else " WHERE ") + " AND ".join(exists)
    return f"SELECT DISTINCT {columns} {text}"


def read_sql(query: Query, mapping: Mapping, read: list[tuple[str, str]] | None = None) -> str:
    """How many rows of the relations behind (alias, attribute) pass the selections on these and have all of them."""
    conditions: dict[str, set[str]] = {}
    for alias, a in read or [(alias, a) for alias, x in query.attributes().items() for a in x]:
        if a in mapping.partner:
            table, column = mapping.partner[a].split(".")
            own = conditions.setdefault(f"{table} AS {alias}_{table}", set())
            own.add(f"{column} IS NOT NULL")
            own.update(_test(column, s.op, s.value) for s in query.selects if (s.alias, s.attribute) == (alias, a))
    counts = [f"(SELECT count(*) FROM {name} WHERE {' AND '.join(sorted(own))})" for name, own in sorted(conditions.items())]
    return f"({' + '.join([*counts, '0'])})"


#: The columns of the source relations.
COLUMNS = {
    "region": "r_regionkey r_name", "nation": "n_nationkey n_name n_regionkey", "customer": "c_custkey c_name c_nationkey c_acctbal c_mktsegment", "supplier": "s_suppkey s_name s_nationkey s_acctbal",
    "part": "p_partkey p_name p_brand p_type p_size p_retailprice", "orders": "o_orderkey o_custkey o_orderstatus o_totalprice o_orderdate o_orderpriority",
    "lineitem": "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate", "events": "event_id ts user_id event_type value props",
}


def source_sql(query: Query, schema: TargetSchema, mappings: list[Mapping]) -> str:
    """Source tuples: all columns of the relations that cover the aliases, null where another mapping has others."""
    parts, every = [], {}
    for m in mappings:
        tables, tests = {}, []
        named = query.attributes()
        if any(a not in m.partner for x in named.values() for a in x):
            continue
        for alias, _ in query.aliases:
            for a in named[alias]:
                tables[alias, m.partner[a].split(".")[0]] = None
        at = lambda alias, a: f"{alias}_{m.partner[a]}"  # noqa: B023, E731
        tests = [_test(at(s.alias, s.attribute), s.op, s.value) for s in query.selects] + [f"{at(j.left, j.left_attribute)} = {at(j.right, j.right_attribute)}" for j in query.joins]
        columns = {f"{alias.lower()}__{t}__{c}": f"{alias}_{t}.{c}" for alias, t in tables for c in COLUMNS[t].split()}
        every |= dict.fromkeys(columns)
        parts.append(f"SELECT DISTINCT {', '.join(f'{x} AS {n}' for n, x in columns.items())}, CAST('{m.probability}' AS DECIMAL(20,10)) AS p FROM {', '.join(f'{t} AS {alias}_{t}' for alias, t in tables)} WHERE {' AND '.join(tests)}")
    names = ", ".join(every)
    return f"SELECT {names}, round(CAST(sum(p) AS DOUBLE), 9) AS probability FROM ({' UNION ALL BY NAME '.join(f'({x})' for x in parts)}) GROUP BY {names}"


def answer_sql(query: Query, schema: TargetSchema, mappings: list[Mapping], value_type: str | None = None) -> str:
    """Sum over all mappings of the mass of each distinct tuple."""
    parts = []
    for m in mappings:
        text = mapping_sql(query, schema, m)
        if text is not None:
            parts.append(f"SELECT *, CAST('{m.probability}' AS DECIMAL(20,10)) AS p FROM ({text})")
    names = ["value"] if query.aggregate else [t.split(".")[1] for _, t in query.projection]
    columns = [f"CAST({n} AS {value_type}) AS {n}" if value_type else n for n in names]
    return f"SELECT {', '.join(columns)}, round(CAST(sum(p) AS DOUBLE), 9) AS probability FROM ({' UNION ALL '.join(parts)}) GROUP BY {', '.join(names)}"


def pairs_values(mappings: list[Mapping]) -> str:
    """VALUES (mapping_id, probability, source, target)."""
    rows = ", ".join(f"({m.id}, CAST('{m.probability}' AS DECIMAL(20,10)), '{s}', '{t}')" for m in mappings for s, t in m.pairs())
    return f"(VALUES {rows}) AS pairs(mapping_id, probability, source, target)"
