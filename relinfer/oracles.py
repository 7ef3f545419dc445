"""Hand-written SQL for DuckDB that gives what the queries should. Weights come from their formulas, not from edge tables."""

from __future__ import annotations

from .plans.cost import RATES, STATIC
from .workloads import LINEITEM_EXACT, ORDERS_EXACT

_W = "(((7 * {i} + 3 * {j} + 5 * {l}) % 17 - 8) / 32.0)::DOUBLE"
_B = "((({j} + {l}) % 5 - 2) / 16.0)::DOUBLE"
_ACT = {
    "relu": "CASE WHEN {z} > 0 THEN {z} ELSE 0.0 END", "linear": "{z}", "sigmoid": "1.0 / (1.0 + exp(-({z})))", "tanh": "tanh({z})",
}
LINEITEM_COLUMNS = "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate"


def exprs(e: dict[str, str]) -> str:
    return ", ".join(f"({v})::DOUBLE AS {k}" for k, v in e.items())


def lineitem_facts(more: str = "") -> str:
    numbered = f"SELECT *, row_number() OVER (ORDER BY {order('spark')}) - 1 AS rid FROM lineitem"
    return f"SELECT rid AS id, {exprs(LINEITEM_EXACT)}{more} FROM ({numbered})"


def order(_: str = "") -> str:
    return LINEITEM_COLUMNS


def orders_facts(more: str = "") -> str:
    return f"SELECT o_orderkey AS id, {exprs(ORDERS_EXACT)}{more} FROM orders"


SINE_FACTS = "SELECT event_id AS id, sin((event_id - 2) / 10.0) AS x0, sin((event_id - 1) / 10.0) AS x1, sin(event_id / 10.0) AS x2 FROM events WHERE event_id >= 2"
EVENT_FACTS = """SELECT event_id AS id, v0 / 512 AS x0, v1 / 512 AS x1, v2 / 512 AS x2 FROM (
  SELECT event_id, lag(value, 2) OVER w AS v0, lag(value, 1) OVER w AS v1, value AS v2, row_number() OVER w AS n FROM events
  WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE n >= 3"""


def dense_ctes(facts: str, n_inputs: int, units: list[int], acts: list[str]) -> str:
    """CTEs f (facts) and p (id, j, a: the last layer)."""
    first = " UNION ALL ".join(f"SELECT id, {k} AS j, x{k} AS a FROM f" for k in range(n_inputs))
    parts = [f"f AS ({facts})", f"a0 AS ({first})"]
    for n, (m, act) in enumerate(zip(units, acts, strict=True), 1):
        w, b = _W.format(i="s.j", j="t.j", l=n), _B.format(j="t.j", l=n)
        z = f"SELECT s.id, t.j, sum(s.a * {w}) + max({b}) AS z FROM a{n - 1} s CROSS JOIN range({m}) t(j) GROUP BY s.id, t.j"
        parts.append(f"a{n} AS (SELECT id, j, {_ACT[act].format(z='z')} AS a FROM ({z}))")
    parts.append(f"p AS (SELECT * FROM a{len(units)})")
    return ",\n".join(parts)


def dense(facts: str, key: str, units: list[int], acts: list[str], n_inputs: int = 4, digits: int | None = None) -> str:
    value = f"round(a, {digits}) + 0.0" if digits is not None else "a + 0.0"
    return f"WITH {dense_ctes(facts, n_inputs, units, acts)}\nSELECT id AS {key}, {value} AS prediction FROM p"


def net(width: int, depth: int) -> tuple[list[int], list[str]]:
    return [width] * depth + [1], ["relu"] * depth + ["linear"]


def lstm_ctes(facts: str, n: int, steps: int = 3) -> str:
    gate = ("i", "f", "c", "o")
    kernel = [_W.format(i="0", j="t.j", l=g + 1) for g in range(4)]
    bias = [_B.format(j="t.j", l=g + 1) for g in range(4)]
    rec = [_W.format(i="s.j", j="t.j", l=g + 6) for g in range(4)]
    sig = lambda x: f"(1.0 / (1.0 + exp(-({x}))))"
    parts = [f"f AS ({facts})"]
    z = ", ".join(f"f.x0 * {kernel[g]} + {bias[g]} AS z{gate[g]}" for g in range(4))
    parts.append(f"z1 AS (SELECT f.id, t.j, f.x0, f.x1, f.x2, {z} FROM f CROSS JOIN range({n}) t(j))")
    parts.append(f"c1 AS (SELECT *, {sig('zi')} * tanh(zc) AS c FROM z1)")
    parts.append(f"h1 AS (SELECT *, {sig('zo')} * tanh(c) AS h FROM c1)")
    for s in range(2, steps + 1):
        r = ", ".join(f"sum(s.h * {rec[g]}) AS r{gate[g]}" for g in range(4))
        parts.append(f"r{s} AS (SELECT s.id, t.j, max(s.x1) AS x1, max(s.x2) AS x2, {r}, max(CASE WHEN s.j = t.j THEN s.c END) AS pc FROM h{s - 1} s CROSS JOIN range({n}) t(j) GROUP BY s.id, t.j)")
        z = ", ".join(f"t.x{s - 1} * {kernel[g]} + {bias[g]} + t.r{gate[g]} AS z{gate[g]}" for g in range(4))
        parts.append(f"z{s} AS (SELECT t.id, t.j, t.x1, t.x2, t.pc, {z} FROM r{s} t)")
        parts.append(f"c{s} AS (SELECT *, {sig('zi')} * tanh(zc) + {sig('zf')} * pc AS c FROM z{s})")
        parts.append(f"h{s} AS (SELECT *, {sig('zo')} * tanh(c) AS h FROM c{s})")
    w = _W.format(i="j", j="0", l=3)
    parts.append(f"p AS (SELECT id, sum(h * {w}) + {_B.format(j='0', l=3)} AS a FROM h{steps} GROUP BY id)")
    return ",\n".join(parts)


def lstm(facts: str, key: str, n: int, digits: int = 6, steps: int = 3) -> str:
    return f"WITH {lstm_ctes(facts, n, steps)}\nSELECT id AS {key}, round(a, {digits}) + 0.0 AS prediction FROM p"


EMBEDDINGS = """x AS (SELECT vec_id AS id, label, unnest(embedding)::DOUBLE AS a, unnest(range(len(embedding)))::INT AS j FROM embeddings)"""


def embeddings_ctes() -> str:
    w1, b1 = _W.format(i="s.j", j="t.j", l=1), _B.format(j="t.j", l=1)
    w2, b2 = _W.format(i="s.j", j="t.j", l=2), _B.format(j="t.j", l=2)
    return (
        f"{EMBEDDINGS}, a1 AS (SELECT id, j, tanh(z) AS a FROM (SELECT s.id, t.j, sum(s.a * {w1}) + max({b1}) AS z FROM x s CROSS JOIN range(16) t(j) GROUP BY s.id, t.j)), "
        f"p AS (SELECT s.id, t.j, sum(s.a * {w2}) + max({b2}) AS a FROM a1 s CROSS JOIN range(10) t(j) GROUP BY s.id, t.j)"
    )


def costs_ctes(rows: str, variants: tuple[str, ...], cells: str = "(VALUES (32), (128), (512)) a(w), (VALUES (2), (4), (8)) b(d)") -> str:
    """costs(w, d, variant, seconds, memory_bytes, moved_bytes) of dense models with 4 inputs and 1 output."""
    rates = ", ".join(f"('{v}', {per!r}::DOUBLE, {fixed!r}::DOUBLE, {byte!r}::DOUBLE)" for v in variants for per, fixed, byte in [RATES[v]])
    return f"""cells AS (SELECT w::DOUBLE AS w, d::DOUBLE AS d, n::DOUBLE AS n, 4.0::DOUBLE * w + (d - 1) * w * w + w AS weights FROM {cells}, ({rows}) r(n)),
  costs AS (SELECT w, d, variant, fixed + per * n * weights * CASE WHEN variant = 'relational' THEN 1 ELSE 2 END + byte * 40 * n AS seconds,
    CASE variant WHEN 'relational' THEN 16 * n * (d * w + 1) WHEN 'client' THEN 40 * n WHEN 'expr' THEN 0 ELSE 4 * (weights + 1024 * (d * w + 1)) + 4096 * 2 * w END AS memory_bytes,
    CASE WHEN variant = 'expr' THEN 0 ELSE 40 * n END AS moved_bytes
    FROM cells, (VALUES {rates}) v(variant, per, fixed, byte))"""


def grades(rows: str = "SELECT 100000") -> str:
    """The qualitative matrix of so many rows: costs against the least of a row of the matrix, and what follows from a variant's form."""
    static = ", ".join(f"('{c}', '{v}', '{g}')" for v, x in STATIC.items() for c, g in x.items())
    kinds = "(VALUES ('performance, small models', 32, 2, TRUE), ('performance, large models', 512, 8, TRUE), ('memory', 128, 4, FALSE)) k(criterion, kw, kd, timed)"
    return f"""WITH {costs_ctes(rows, tuple(STATIC))},
  m AS (SELECT criterion, variant, CASE WHEN timed THEN seconds ELSE memory_bytes END AS x FROM costs, {kinds} WHERE w = kw AND d = kd),
  r AS (SELECT criterion, variant, x / min(x) OVER (PARTITION BY criterion) AS x FROM m)
  SELECT criterion, variant, CASE WHEN x <= 3 THEN 'good' WHEN x <= 12 THEN 'medium' ELSE 'bad' END AS grade FROM r
  UNION ALL SELECT * FROM (VALUES {static}) s(criterion, variant, grade)"""
