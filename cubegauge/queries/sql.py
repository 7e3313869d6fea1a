"""DuckDB SQL that states, independently of Spark, what the methods' queries must return."""

from __future__ import annotations

from collections.abc import Sequence

from ..functions.bits import PHI
from ..plans.model import CubeSpec, GroupBy, chosen
from ..plans.workloads import DOMAIN_SQL, SPECS, flat_sql


def lattice(spec: CubeSpec, combos: Sequence[GroupBy] | None = None, levels: bool = True) -> str:
    rows = ", ".join(f"({g.gid}, '{g.label}'" + "".join(f", {a}" for a in g.levels) * levels + ")" for g in chosen(spec, combos))
    names = "gid, group_by" + "".join(f", a{i}" for i in range(len(spec.dims))) * levels
    return f"SELECT * FROM (VALUES {rows}) AS t({names})"


def lattice_joined(spec: CubeSpec) -> str:
    """The lattice as a cross product of level tables."""
    tables = []
    for i, d in enumerate(spec.dims):
        rows = ", ".join(["(0, NULL)", *(f"({k + 1}, '{n}')" for k, n in enumerate(d.levels))])
        tables.append(f"(VALUES {rows}) AS t{i}(a{i}, n{i})")
    gid = "0"
    for i, d in enumerate(spec.dims):
        gid = f"({gid}) * {len(d.levels) + 1} + a{i}"
    label = "concat_ws(',', " + ", ".join(f"n{i}" for i in range(len(spec.dims))) + ")"
    return f"SELECT ({gid})::INTEGER AS gid, CASE WHEN {label} = '' THEN '()' ELSE {label} END AS group_by, " + ", ".join(f"a{i}" for i in range(len(spec.dims))) + " FROM " + ", ".join(tables)


def sizes(spec: CubeSpec, flat: str = "flat", combos: Sequence[GroupBy] | None = None) -> str:
    parts = []
    for g in chosen(spec, combos):
        inner = f"SELECT DISTINCT {', '.join(g.columns)} FROM {flat}" if g.columns else "SELECT 1"
        parts.append(f"SELECT {g.gid} AS gid, '{g.label}' AS group_by, count(*) AS size FROM ({inner})")
    return "\n UNION ALL ".join(parts)


def exact(name: str, z: int = 0, combos: Sequence[GroupBy] | None = None) -> str:
    return f"WITH flat AS MATERIALIZED ({flat_sql(name, z)}) {sizes(SPECS[name], 'flat', combos)}"


def stats_domain(spec: CubeSpec) -> str:
    parts = [f"SELECT {i} AS dim, {k + 1} AS level, ({DOMAIN_SQL[c]}) AS n_distinct" for i, d in enumerate(spec.dims) for k, c in enumerate(d.levels)]
    return " UNION ALL ".join(parts)


def stats_observed(spec: CubeSpec, flat: str = "flat") -> str:
    parts = [f"SELECT {i} AS dim, {k + 1} AS level, (SELECT count(*) FROM (SELECT DISTINCT {c} FROM {flat})) AS n_distinct" for i, d in enumerate(spec.dims) for k, c in enumerate(d.levels)]
    return " UNION ALL ".join(parts)


def expected(n: str = "n", r: str = "r") -> str:
    """The closed form without expm1 and log1p, in compensated steps; needs columns n and r."""
    log = f"(CASE WHEN 1 - 1 / {n} = 1 THEN -1 / {n} ELSE (-1 / {n}) * ln(1 - 1 / {n}) / ((1 - 1 / {n}) - 1) END)"
    y = f"({r} * {log})"
    v = f"exp({y})"
    return (
        f"CASE WHEN {r} <= 0 OR {n} <= 0 THEN 0.0 WHEN {n} = 1 THEN 1.0 ELSE "
        f"-{n} * (CASE WHEN {v} = 1 THEN {y} WHEN {v} = 0 THEN -1.0 ELSE ({v} - 1) * {y} / ln({v}) END) END"
    )


def analytic(spec: CubeSpec, stats: str, rows: str, combos: Sequence[GroupBy] | None = None, form: str | None = None) -> str:
    """``gid, group_by, est`` from a stats query and a scalar row count."""
    joins = "".join(f" LEFT JOIN stats s{i} ON s{i}.dim = {i} AND s{i}.level = l.a{i}" for i in range(len(spec.dims)))
    n = " * ".join(f"coalesce(s{i}.n_distinct::DOUBLE, 1.0)" for i in range(len(spec.dims)))
    return (
        f"SELECT gid, group_by, {form or expected()} AS est FROM (SELECT gid, group_by, {n} AS n, ({rows})::DOUBLE AS r "
        f"FROM ({lattice(spec, combos)}) l{joins})"
    )


def tagged(column: str) -> str:
    return f"CASE WHEN {column} IS NULL THEN 'N' ELSE concat('V', length({column}::VARCHAR), ':', {column}::VARCHAR) END"


def number(text: str) -> str:
    return f"('0x' || substr(md5({text}), 1, 15))::BIGINT"


def hashed(spec: CubeSpec, flat: str = "flat", combos: Sequence[GroupBy] | None = None, keep: str = "") -> str:
    parts = []
    for g in chosen(spec, combos):
        values = [tagged(d.levels[a - 1]) if a else "'A'" for d, a in zip(spec.dims, g.levels)]
        text = f"concat_ws('|', {g.gid}, {', '.join(values)})"
        parts.append(f"SELECT {g.gid} AS gid, {number(text)} AS h{keep} FROM {flat}")
    return " UNION ALL ".join(parts)


def rho(y: str, length: int) -> str:
    return f"least(bit_count(xor({y}, -1::BIGINT) & ({y} - 1)), {length - 1})::INTEGER"


def trailing(bits: str) -> str:
    return f"bit_count({bits} & xor({bits} + 1, -1::BIGINT))"


def bit_rows(inner: str, m: int, length: int, keep: str = "") -> str:
    return f"SELECT gid, (h % {m})::INTEGER AS lot, {rho(f'((h // {m}) & {(1 << length) - 1}::BIGINT)', length)} AS bit{keep} FROM ({inner})"


def sketch(spec: CubeSpec, flat: str = "flat", m: int = 64, length: int = 32, combos: Sequence[GroupBy] | None = None) -> str:
    return f"SELECT gid, lot, bit_or(1::BIGINT << bit) AS bits FROM ({bit_rows(hashed(spec, flat, combos), m, length)}) GROUP BY gid, lot"


def counters(spec: CubeSpec, flat: str = "flat", m: int = 64, length: int = 32, combos: Sequence[GroupBy] | None = None) -> str:
    return f"SELECT gid, lot, bit, count(*) AS hits FROM ({bit_rows(hashed(spec, flat, combos), m, length)}) GROUP BY ALL"


def read(spec: CubeSpec, sketch_sql: str, m: int = 64, combos: Sequence[GroupBy] | None = None, kappa: bool = False) -> str:
    a = f"(z / {m}.0)"
    est = f"(pow(2.0, {a}) - pow(2.0, {a} * -1.75)) * {m / PHI!r}" if kappa else f"pow(2.0, {a}) * {m / PHI!r}"
    return (
        f"SELECT l.gid, l.group_by, coalesce(e.est, 0.0) AS est FROM ({lattice(spec, combos, False)}) l LEFT JOIN "
        f"(SELECT gid, {est} AS est FROM (SELECT gid, sum({trailing('bits')}) AS z FROM ({sketch_sql}) GROUP BY gid)) e ON l.gid = e.gid"
    )


def sampled(table: str, size: int, key: Sequence[str]) -> str:
    text = "concat_ws('|', " + ", ".join(f"coalesce({c}::VARCHAR, '~')" for c in key) + ")"
    return f"SELECT * FROM {table} ORDER BY md5({text}), {text} LIMIT {size}"


def scaled(spec: CubeSpec, sample: str, rows: str, combos: Sequence[GroupBy] | None = None) -> str:
    return f"SELECT gid, group_by, size * (({rows})::DOUBLE / (SELECT count(*) FROM {sample})) AS est FROM ({sizes(spec, sample, combos)})"


def rounded(query: str, columns: dict[str, int], others: str = "gid, group_by") -> str:
    return f"SELECT {others}, " + ", ".join(f"round({c}, {k}) AS {c}" for c, k in columns.items()) + f" FROM ({query})"


def portable_fact(spec: CubeSpec, sizes: dict[str, int], n_rows: int, z: float, name: str = "fact") -> list[str]:
    """CTEs that end in ``name``: rows drawn by whole-number Zipf weights and md5."""
    ctes, joins, columns = [], "", ["i.id"]
    for d in spec.dims:
        base = d.levels[0]
        divisor = " * ".join((["sqrt(k)"] if 2 * z % 2 else ["1.0::DOUBLE"]) + ["k::DOUBLE"] * int(z))
        ctes.append(f"{name}_w_{base} AS (SELECT k - 1 AS member, floor({1 << 40}.0::DOUBLE / ({divisor}))::BIGINT AS w FROM range(1, {sizes[base] + 1}) AS r(k))")
        ctes.append(f"{name}_c_{base} AS MATERIALIZED (SELECT member, coalesce(sum(w) OVER (ORDER BY member ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS low FROM {name}_w_{base})")
        key = number(f"concat_ws('|', '{base}', id)")
        ctes.append(f"{name}_{base} AS MATERIALIZED (SELECT id, member AS {base} FROM (SELECT id, {key} % (SELECT sum(w)::BIGINT FROM {name}_w_{base}) AS u FROM range({n_rows}) AS r(id)) ASOF JOIN {name}_c_{base} ON u >= low)")
        joins += f" JOIN {name}_{base} USING (id)"
        columns.append(base)
        inner = base
        for parent in d.levels[1:]:
            inner = f"({number(f"concat_ws('|', '{parent}', {inner})")} % {sizes[parent]})"
            columns.append(f"{inner} AS {parent}")
    ctes.append(f"{name} AS MATERIALIZED (SELECT {', '.join(columns)} FROM range({n_rows}) AS i(id){joins})")
    return ctes
