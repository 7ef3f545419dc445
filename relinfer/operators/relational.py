"""The relational variant: the inference join as joins and aggregations with the edge table, in the DataFrame API.

Four building blocks follow each other: input, layer forward (once a layer; an LSTM alternates kernel and recurrent steps),
activation and output. A state row is (id columns, node, a). The model side is broadcast: its size is bounded by a check, and
beyond the bound the join is left to Spark. Facts are hash-partitioned on their ids once; grouping on (ids, node) keeps that.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.activations import ACTIVATIONS
from ..plans.models import Model
from ..plans.spec import LSTM, ModelSpec, edge_count
from ..sources.edges import ARTIFICIAL, GATES, ModelTable, bias_rows, to_edges

#: Edges of a model that are broadcast at most (14 columns of 4 bytes each).
BROADCAST_EDGES = 8_000_000
#: Widest layer for ordered aggregation, which tests every target for each joined row.
ORDERED_WIDTH = 64
#: Targets that one row of a blocked edge table leads to at most: a sum each, and below 100 columns, beyond which no code is generated.
BLOCK = 32


@dataclass
class Relation:
    """A model on the relational side: its description, its edges, and how they are looked up."""

    spec: ModelSpec
    edges: DataFrame
    ids: str = "unique"
    biases: DataFrame | None = None
    model_filter: str = "node_range"

    @staticmethod
    def of(spark, model: Model, ids: str = "unique", bias: str = "replicated", model_filter: str = "node_range") -> Relation:
        return Relation(model.spec, to_edges(spark, model, ids, bias), ids, bias_rows(spark, model) if bias == "separate" else None, model_filter)

    @staticmethod
    def of_table(table: ModelTable, model_filter: str = "node_range") -> Relation:
        """On a table of edges that is there already, as a catalog holds it."""
        return Relation(table.spec, table.edges, "unique", None, model_filter)

    def _small(self, df: DataFrame) -> DataFrame:
        return F.broadcast(df) if edge_count(self.spec) <= BROADCAST_EDGES else df

    def slice(self, sub: int, columns: list[str]) -> DataFrame:
        """Edges into a sublayer with global source (e_in) and target (e_node) numbers."""
        s = self.spec.sublayers()[sub]
        if self.ids == "pair":
            lo_in = self.spec.sublayers()[s.source].lo if s.source >= 0 else 0
            some = self.edges if self.model_filter == "none" else self.edges.where(F.col("layer") == sub)
            if self.model_filter == "none":
                some = some.where(F.col("layer") == sub)
            return self._small(some.select((F.col("node_in") + lo_in * (F.col("node_in") >= 0).cast("int")).alias("e_in"), (F.col("node") + s.lo).alias("e_node"), *columns))
        some = self.edges if self.model_filter == "none" else self.edges.where(F.col("node").between(s.lo, s.hi))
        return self._small(some.select(F.col("node_in").alias("e_in"), F.col("node").alias("e_node"), *columns))

    def blocks(self, sub: int) -> tuple[DataFrame, DataFrame, int]:
        """The edges into a sublayer, those of a source to up to BLOCK targets side by side: (e_in, e_block, e_<j>); (b_block, b_<j>, b_nodes), the
        biases and numbers of a block's targets; and how many targets a block has. Edges given twice count twice, as in rows of their own;
        one that is missing weighs nothing, as in a matrix. No column is null, which spares the sums a test for each product."""
        s = self.spec.sublayers()[sub]
        size = -(-s.width // -(-s.width // BLOCK))
        at = F.col("e_node") - s.lo
        e = self.slice(sub, ["w_i"] if self.biases is not None else ["w_i", "b_i"]).where(at.between(0, s.width - 1))
        e = e.select("*", F.floor(at / size).cast("int").alias("e_block"), (at % size).alias("e_at"))
        if self.biases is not None:
            e = e.join(F.broadcast(self.biases.select("node", F.col("b").alias("b_i"))), F.col("e_node") == F.col("node"))
        of = lambda f, c, name: [F.coalesce(f(F.when(F.col("e_at") == j, F.col(c).cast("double"))), F.lit(0.0)).alias(f"{name}_{j}") for j in range(size)]
        wide = e.groupBy("e_in", "e_block").agg(*of(F.sum, "w_i", "e"))
        nodes = F.array(*[F.when(F.col("e_block") * size + j < s.width, F.col("e_block") * size + (s.lo + j)) for j in range(size)])
        biases = e.groupBy("e_block").agg(*of(F.max, "b_i", "b")).select(F.col("e_block").alias("b_block"), nodes.alias("b_nodes"), *[f"b_{j}" for j in range(size)])
        return self._small(wide), self._small(biases), size


def dense_input(df: DataFrame, ids: list[str], cols: list[str], rel: Relation, transpose: str = "cross", payload: list[str] = ()) -> DataFrame:
    """(ids, node, a): one row for each fact and input. transpose: `cross` (with the input nodes), `explode`, `stack` or `unpivot`."""
    keep = [*ids, *payload]
    values = [F.col(c).cast("double") for c in cols]
    if transpose == "cross":
        nodes = rel.slice(0, ["w_i"]).where(F.col("e_in") == ARTIFICIAL)
        pick = values[-1]
        for k in range(len(cols) - 2, -1, -1):
            pick = F.when(F.col("e_node") == k, values[k]).otherwise(pick)
        return df.crossJoin(F.broadcast(nodes)).select(*keep, F.col("e_node").alias("node"), (pick * F.col("w_i")).alias("a"))
    if transpose == "explode":
        return df.select(*keep, F.posexplode(F.array(*values)).alias("node", "a"))
    named = df.select(*keep, *[v.alias(f"in_{k}") for k, v in enumerate(values)])
    if transpose == "stack":
        pairs = ", ".join(f"{k}, in_{k}" for k in range(len(cols)))
        return named.select(*keep, F.expr(f"stack({len(cols)}, {pairs}) as (node, a)"))
    if transpose == "unpivot":
        long = named.unpivot(keep, [f"in_{k}" for k in range(len(cols))], "input", "a")  # drops no row: nulls stay
        return long.select(*keep, F.substring("input", 4, 9).cast("int").alias("node"), "a")
    raise ValueError(f"unknown transpose {transpose!r}")


def activate(state: DataFrame, name: str, column: str = "a") -> DataFrame:
    return state.withColumn(column, ACTIVATIONS[name](F.col(column)))


def dense_forward(state: DataFrame, ids: list[str], rel: Relation, sub: int, aggregation: str = "hash", payload: list[str] = ()) -> DataFrame:
    """One layer: joins each state row with the edges that leave its node, and sums by target. A null input makes all targets null."""
    s = rel.spec.sublayers()[sub]
    weights = ["w_i"] if rel.biases is not None else ["w_i", "b_i"]
    e = rel.slice(sub, weights)
    joined = state.join(e, F.col("node") == F.col("e_in"))
    product = F.col("a") * F.col("w_i").cast("double")
    # sums skip nulls; a target is null if any of its terms is
    carried = [F.first(c).alias(c) for c in payload]
    whole = F.count(F.col("a")) == F.count(F.lit(1))
    if aggregation == "ordered":
        if s.width > ORDERED_WIDTH or payload:
            raise ValueError(f"ordered aggregation is for layers of at most {ORDERED_WIDTH} nodes, without payload")
        sums = [F.sum(F.when(F.col("e_node") == s.lo + j, product)) + F.max(F.when(F.col("e_node") == s.lo + j, F.col("b_i"))).cast("double") for j in range(s.width)]
        wide = joined.sortWithinPartitions(*ids).groupBy(*ids).agg(F.array(*[F.when(whole, x) for x in sums]).alias("z"))
        nodes = F.broadcast(state.sparkSession.range(s.lo, s.hi + 1).select(F.col("id").cast("int").alias("node")))
        out = wide.crossJoin(nodes).select(*ids, "node", F.element_at("z", F.col("node") - (s.lo - 1)).alias("a"))
        return activate(out, s.activation)
    if aggregation == "blocks":
        return activate(_forward_blocks(state, ids, rel, sub, payload), s.activation)
    total = F.when(whole, F.sum(product))
    if rel.biases is None:
        out = joined.groupBy(*ids, F.col("e_node").alias("node")).agg((total + F.max("b_i").cast("double")).alias("a"), *carried)
    else:
        sums = joined.groupBy(*ids, F.col("e_node").alias("node")).agg(total.alias("z"), *carried)
        b = rel.biases.where(F.col("node").between(s.lo, s.hi)).withColumnRenamed("node", "b_node")
        out = sums.join(F.broadcast(b), F.col("node") == F.col("b_node")).select(*ids, "node", (F.col("z") + F.col("b").cast("double")).alias("a"), *payload)
    return activate(out, s.activation)


def _forward_blocks(state: DataFrame, ids: list[str], rel: Relation, sub: int, payload: list[str]) -> DataFrame:
    """Joins each state row with the blocks of edges that leave its node, and sums each target of a block by (ids, block): the products and
    sums of the other forms in 1 / BLOCK of their joined rows, with one entry of the hash table for a block, not for a target."""
    e, b, size = rel.blocks(sub)
    joined = state.join(e, F.col("node") == F.col("e_in"))
    a = F.coalesce("a", F.lit(0.0))
    sums = [F.sum(a * F.col(f"e_{j}")).alias(f"z_{j}") for j in range(size)]
    z = joined.groupBy(*ids, "e_block").agg(*sums, F.bool_or(F.isnull("a")).alias("lost"), *[F.first(c).alias(c) for c in payload])
    totals = F.array(*[F.col(f"z_{j}") + F.col(f"b_{j}") for j in range(size)])
    out = z.join(b, F.col("e_block") == F.col("b_block")).select(*ids, *payload, "b_nodes", "lost", F.posexplode(totals).alias("at", "z"))
    # numbers are looked up: reckoning them checks for overflow in each state row, which takes as long as a quarter of the sums
    out = out.select(*ids, F.get("b_nodes", F.col("at")).alias("node"), F.when(~F.col("lost"), F.col("z")).alias("a"), *payload)
    return out.where(F.col("node").isNotNull())


def _gates(z: dict[str, Column], c_before: Column | None) -> tuple[Column, Column]:
    sig, tanh = ACTIVATIONS["sigmoid"], ACTIVATIONS["tanh"]
    c = sig(z["i"]) * tanh(z["c"])
    if c_before is not None:
        c = sig(z["f"]) * c_before + c
    return sig(z["o"]), c


def lstm_input(df: DataFrame, ids: list[str], cols: list[str], rel: Relation) -> DataFrame:
    """(ids, node of the kernel sublayer, in_1 up to in_<steps>) for each fact and LSTM node. Values are columns, not an array: grouping by a
    hash table, which the recurrent step needs, holds numbers alone."""
    kernel = rel.spec.sublayers()[1]
    nodes = F.broadcast(df.sparkSession.range(kernel.lo, kernel.hi + 1).select(F.col("id").cast("int").alias("node")))
    return df.select(*ids, *[F.col(c).cast("double").alias(x) for c, x in zip(cols, _inputs(rel), strict=True)]).crossJoin(nodes)


def _inputs(rel: Relation, t: int = 1) -> list[str]:
    """Columns of the inputs from the t-th on."""
    return [f"in_{k}" for k in range(t, rel.spec.layers[0].steps + 1)]


def lstm_kernel_step(state: DataFrame, ids: list[str], rel: Relation, t: int) -> DataFrame:
    """Takes the t-th input (from 1) into the gates: (ids, node, later inputs, h, c)."""
    e = rel.slice(1, [f"{k}_{g}" for k in "wb" for g in GATES])
    joined = state.join(e, F.col("node") == F.col("e_node"))
    x, later = F.col(f"in_{t}"), _inputs(rel, t + 1)
    z = {g: x * F.col(f"w_{g}").cast("double") + F.col(f"b_{g}").cast("double") for g in GATES}
    if t > 1:
        z = {g: z[g] + F.col(f"r_{g}") for g in GATES}
    o, c = _gates(z, F.col("c_before") if t > 1 else None)
    first = joined.select(*ids, "node", *later, o.alias("o"), c.alias("c"))
    return first.select(*ids, "node", *later, (F.col("o") * F.tanh("c")).alias("h"), "c")


def lstm_recurrent_step(state: DataFrame, ids: list[str], rel: Relation, t: int) -> DataFrame:
    """Before the t-th input: products of the hidden state with the four recurrent matrices; a node's own cell rides on its diagonal edge."""
    kernel, rec = rel.spec.sublayers()[1:3]
    shift = rec.lo - kernel.lo
    e = rel.slice(2, [f"u_{g}" for g in GATES])
    joined = state.join(e, F.col("node") == F.col("e_in"))
    sums = [F.sum(F.col("h") * F.col(f"u_{g}").cast("double")).alias(f"r_{g}") for g in GATES]
    own = F.max(F.when(F.col("e_in") == F.col("e_node") - shift, F.col("c"))).alias("c_before")
    return joined.groupBy(*ids, (F.col("e_node") - shift).alias("node")).agg(*sums, own, *[F.max(x).alias(x) for x in _inputs(rel, t)])


def lstm_unroll(state: DataFrame, ids: list[str], rel: Relation, steps: int) -> DataFrame:
    """All steps of the layer as one plan; the edges back in time are not stored, the plan repeats instead. (ids, node, a) with the nodes of
    the recurrent sublayer, from which the next layer's edges leave."""
    kernel, rec = rel.spec.sublayers()[1:3]
    for t in range(1, steps + 1):
        if t > 1:
            state = lstm_recurrent_step(state, ids, rel, t)
        state = lstm_kernel_step(state, ids, rel, t)
    return state.select(*ids, (F.col("node") + (rec.lo - kernel.lo)).alias("node"), F.col("h").alias("a"))


def trace(rel: Relation, df: DataFrame, ids: list[str], cols: list[str], layer: int | None = None, transpose: str = "cross", aggregation: str = "hash", payload: list[str] = ()) -> DataFrame:
    """State after a layer (0: the input; None: the last one)."""
    spec = rel.spec
    last = len(spec.layers) if layer is None else layer
    k, sub = 0, 0
    if spec.recurrent:
        if layer == 0:
            return lstm_input(df, ids, cols, rel)
        state, k, sub = lstm_unroll(lstm_input(df, ids, cols, rel), ids, rel, spec.layers[0].steps), 1, 2
    else:
        state = dense_input(df, ids, cols, rel, transpose, payload)
    while k < last:
        k, sub = k + 1, sub + 1
        state = dense_forward(state, ids, rel, sub, aggregation, payload)
    return state


def output_single(state: DataFrame, facts: DataFrame, ids: list[str], name: str, strategy: str | None = None) -> DataFrame:
    """Joins the one prediction back to its fact row. strategy: a join hint such as MERGE or SHUFFLE_HASH."""
    p = state.select(*ids, F.col("a").alias(name))
    return facts.join(p.hint(strategy) if strategy else p, ids)


def output_multi(state: DataFrame, facts: DataFrame, ids: list[str], names: list[str], lo: int, how: str = "pivot") -> DataFrame:
    """Joins several predictions back: `joins` (one for each output node) or `pivot` (one conditional aggregation)."""
    if how == "joins":
        for k, name in enumerate(names):
            facts = facts.join(state.where(F.col("node") == lo + k).select(*ids, F.col("a").alias(name)), ids)
        return facts
    p = state.groupBy(*ids).agg(*[F.max(F.when(F.col("node") == lo + k, F.col("a"))).alias(n) for k, n in enumerate(names)])
    return facts.join(p, ids)


class _Planned:
    """Settings under which a plan is made, for ordered aggregation alone."""

    SETTINGS = {"spark.sql.execution.replaceHashWithSortAgg": "true", "spark.sql.optimizer.excludedRules": "org.apache.spark.sql.catalyst.optimizer.EliminateSorts"}

    def __init__(self, spark):
        self.conf = spark.conf

    def __enter__(self):
        self.old = {k: self.conf.get(k, None) for k in self.SETTINGS}
        for k, v in self.SETTINGS.items():
            self.conf.set(k, v)

    def __exit__(self, *_):
        for k, v in self.old.items():
            self.conf.unset(k) if v is None else self.conf.set(k, v)


def relational_infer(
    df: DataFrame, model: Model | Relation, inputs: list[str], ids: list[str], outputs: list[str] | None = None, partitions: int | None = None,
    transpose: str = "cross", aggregation: str = "hash", projection: str = "late", how: str = "pivot", strategy: str | None = None,
    bias: str = "replicated", id_form: str = "unique", model_filter: str = "node_range", form: str = "nested",
) -> DataFrame:
    """Appends predictions to rows that ids tell apart. Rows whose ids are null are dropped by the final join: ids are keys.

    partitions: hash-partitions facts on their ids first; omit it for tables bucketed by them. projection: `late` joins payload
    back at the end, `early` carries it through every layer. form: `nested` (one lazy plan) or `iterative` (the state of each
    layer is checkpointed, which bounds the plan).
    """
    from .native import output_names, with_outputs

    rel = model if isinstance(model, Relation) else Relation.of(df.sparkSession, model, id_form, bias, model_filter)
    names = output_names(rel.spec.n_outputs, outputs)
    with_outputs(df, names)
    facts = df.repartition(partitions, *ids) if partitions else df
    payload = [c for c in df.columns if c not in ids] if projection == "early" else []
    if aggregation == "ordered":
        if not partitions:
            facts = facts.repartition(*ids)
        facts = facts.sortWithinPartitions(*ids)
    if form == "iterative":
        state = trace(rel, facts, ids, inputs, 0 if not rel.spec.recurrent else 1, transpose, aggregation, payload)
        subs = len(rel.spec.sublayers())
        for sub in range(3 if rel.spec.recurrent else 1, subs):
            state = dense_forward(state, ids, rel, sub, aggregation, payload)
            state = _cut(state)
    else:
        state = trace(rel, facts, ids, inputs, None, transpose, aggregation, payload)
    lo = rel.spec.sublayers()[-1].lo
    if projection == "early":
        if len(names) != 1:
            raise ValueError("early projection is for one output")
        return state.select(*df.columns, F.col("a").alias(names[0]))
    out = output_single(state, facts, ids, names[0], strategy) if len(names) == 1 else output_multi(state, facts, ids, names, lo, how)
    out = out.select(*df.columns, *names)
    if aggregation == "ordered":
        with _Planned(df.sparkSession):
            out._jdf.queryExecution().executedPlan()
    return out


def _cut(df: DataFrame) -> DataFrame:
    """A reliable checkpoint where a folder for it is set; else the plan goes on growing."""
    spark = df.sparkSession
    if spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir():
        return df.checkpoint()
    return df


def is_lstm(spec: ModelSpec) -> bool:
    return isinstance(spec.layers[0], LSTM)
