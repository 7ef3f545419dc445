"""Inference as one SQL statement over an edge table, for Spark or DuckDB.

Every statement reads a fact table and an edge table of the unique form. `nested` puts each layer's query inside the next one's
FROM, `cte` chains them by name. Both are the same plan.
"""

from __future__ import annotations

from ..functions.activations import SQL_ACTIVATIONS
from ..sources.edges import GATES
from .spec import ModelSpec


class _Writer:
    def __init__(self, spec: ModelSpec, fact: str, model: str, cols: list[str], ids: list[str], dialect: str):
        if dialect not in ("spark", "duckdb"):
            raise ValueError(f"unknown dialect {dialect!r}")
        self.spec, self.fact, self.model, self.cols, self.ids, self.dialect = spec.validate(), fact, model, cols, ids, dialect
        self.subs = spec.sublayers()
        self.keys = ", ".join(ids)
        self.s_keys = ", ".join(f"s.{c}" for c in ids)

    def real(self, x: str) -> str:
        return f"CAST({x} AS DOUBLE)"

    def edges(self, sub: int, columns: list[str]) -> str:
        s = self.subs[sub]
        return f"(SELECT node_in, node, {', '.join(columns)} FROM {self.model} WHERE node BETWEEN {s.lo} AND {s.hi})"

    def input(self) -> str:
        pick = "CASE e.node " + " ".join(f"WHEN {k} THEN {self.real('s.' + c)}" for k, c in enumerate(self.cols)) + " END"
        return f"SELECT {self.s_keys}, e.node AS node, {pick} * e.w_i AS a FROM {self.fact} s CROSS JOIN {self.edges(0, ['w_i'])} e"

    def dense(self, sub: int, source: str) -> str:
        act = SQL_ACTIVATIONS[self.subs[sub].activation]("z", self.dialect)
        z = f"CASE WHEN count(s.a) = count(*) THEN sum(s.a * {self.real('e.w_i')}) END + {self.real('max(e.b_i)')}"
        inner = f"SELECT {self.s_keys}, e.node AS node, {z} AS z FROM {source} s JOIN {self.edges(sub, ['w_i', 'b_i'])} e ON s.node = e.node_in GROUP BY {self.s_keys}, e.node"
        return f"SELECT {self.keys}, node, {act} AS a FROM ({inner}) q"

    def lstm_input(self) -> str:
        k = self.subs[1]
        series = ", ".join(f"{self.real('s.' + c)} AS x{t + 1}" for t, c in enumerate(self.cols))
        return f"SELECT {self.s_keys}, e.node AS node, {series} FROM {self.fact} s CROSS JOIN (SELECT node FROM {self.model} WHERE node BETWEEN {k.lo} AND {k.hi}) e"

    def kernel(self, t: int, source: str) -> str:
        """The t-th value enters the gates; values still to come are carried."""
        sig = lambda x: SQL_ACTIVATIONS["sigmoid"](x, self.dialect)
        later = [f"x{k}" for k in range(t + 1, len(self.cols) + 1)]
        z = {g: f"s.x{t} * {self.real(f'e.w_{g}')} + {self.real(f'e.b_{g}')}" + (f" + s.r_{g}" if t > 1 else "") for g in GATES}
        carried = "".join(f", s.{x}" for x in later)
        inner = f"SELECT {self.s_keys}, s.node{carried}{', s.c_before' * (t > 1)}, {', '.join(f'{v} AS z_{g}' for g, v in z.items())} FROM {source} s JOIN {self.edges(1, [f'{k}_{g}' for k in 'wb' for g in GATES])} e ON s.node = e.node"
        c = f"({sig('z_i')}) * tanh(z_c)" + (f" + ({sig('z_f')}) * c_before" if t > 1 else "")
        carried = "".join(f", {x}" for x in later)
        middle = f"SELECT {self.keys}, node{carried}, {sig('z_o')} AS o, {c} AS c FROM ({inner}) q"
        return f"SELECT {self.keys}, node{carried}, o * tanh(c) AS h, c FROM ({middle}) q"

    def recurrent(self, t: int, source: str) -> str:
        shift = self.subs[2].lo - self.subs[1].lo
        later = "".join(f", max(s.x{k}) AS x{k}" for k in range(t, len(self.cols) + 1))
        sums = ", ".join(f"sum(s.h * {self.real(f'e.u_{g}')}) AS r_{g}" for g in GATES)
        own = f"max(CASE WHEN e.node_in = e.node - {shift} THEN s.c END) AS c_before"
        return f"SELECT {self.s_keys}, e.node - {shift} AS node{later}, {sums}, {own} FROM {source} s JOIN {self.edges(2, [f'u_{g}' for g in GATES])} e ON s.node = e.node_in GROUP BY {self.s_keys}, e.node"

    def output(self, source: str, names: list[str]) -> str:
        on = " AND ".join(f"f.{c} = p.{c}" for c in self.ids)
        lo = self.subs[-1].lo
        picks = ", ".join(f"max(CASE WHEN s.node = {lo + k} THEN s.a END) AS {n}" for k, n in enumerate(names))
        return f"SELECT f.*, {', '.join(f'p.{n}' for n in names)} FROM {self.fact} f JOIN (SELECT {self.s_keys}, {picks} FROM {source} s GROUP BY {self.s_keys}) p ON {on}"

    def steps(self) -> list:
        if not self.spec.recurrent:
            return [lambda _: self.input()] + [lambda s, k=k: self.dense(k, s) for k in range(1, len(self.subs))]
        shift = self.subs[2].lo - self.subs[1].lo
        out = [lambda _: self.lstm_input(), lambda s: self.kernel(1, s)]
        for t in range(2, len(self.cols) + 1):
            out += [lambda s, t=t: self.recurrent(t, s), lambda s, t=t: self.kernel(t, s)]
        out.append(lambda s: f"SELECT {self.s_keys}, s.node + {shift} AS node, s.h AS a FROM {s} s")
        return out + [lambda s, k=k: self.dense(k, s) for k in range(3, len(self.subs))]


def generate_sql(spec: ModelSpec, fact: str, model: str, cols: list[str], ids: list[str], dialect: str = "spark", form: str = "nested", outputs: list[str] | None = None) -> str:
    """A statement that returns the fact columns and predictions."""
    from ..operators.native import output_names

    w, names = _Writer(spec, fact, model, cols, ids, dialect), output_names(spec.n_outputs, outputs)
    if form == "recursive":
        raise ValueError("a recursive statement cannot aggregate over its own rows in Spark SQL; use form='nested', 'cte', or the iterative form of relational_infer")
    if form == "nested":
        text = ""
        for step in w.steps():
            text = step(f"({text})")
        return w.output(f"({text})", names)
    if form != "cte":
        raise ValueError(f"unknown form {form!r}")
    parts, last = [], ""
    for k, step in enumerate(w.steps()):
        parts.append(f"step_{k} AS ({step(last)})")
        last = f"step_{k}"
    return f"WITH {', '.join(parts)} {w.output(last, names)}"
