"""Queries by name, each over whole tables, and the SQL that gives the same rows in DuckDB."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as O  # noqa: N812
from . import workloads as W  # noqa: N812
from .functions import features as X  # noqa: N812
from .functions.slicing import exact_quantile
from .metrics import agreement, model_table_size
from .operators import joins
from .operators.api import assert_same, infer
from .operators.native import native_infer, parallel_pack
from .operators.relational import Relation, relational_infer
from .operators.sqlext import sql_infer
from .operators.udfs import register_functions
from .plans.cost import VARIANTS, choose_variant, estimate_cost, qualitative_matrix, relational_rows
from .plans.models import Model, from_layer_weights, make_dense, make_lstm, perceptron, xor
from .plans.spec import edge_count, param_count
from .plans.sqlgen import generate_sql
from .sources.catalog import ModelCatalog
from .sources.edges import ModelTable, check_edges, of_model, to_edges
from .sources.facts import load, replicate, shared_folder, with_row_id, written
from .streaming.scoring import drain_to, stream_events, stream_infer, stream_relational, stream_series, windowed

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


F4 = W.FEATURES
SERIES = ["s0", "s1", "s2"]
ORDERS_NET = O.dense(O.orders_facts(), "o_orderkey", *O.net(8, 2))


def _orders(s: SparkSession, d: str, **options) -> DataFrame:
    return W.score(W.orders_exact(s, d), options.pop("model", None) or make_dense(8, 2), F4, "o_orderkey", options.pop("variant", "relational"), **options)


# ---------------------------------------------------------------------------------------------
# Dense networks

for _w, _d in ((8, 1), (8, 2), (8, 4)):
    query(f"dense_w{_w}_d{_d}", O.dense(O.lineitem_facts(), "rid", *O.net(_w, _d)))(lambda s, d, w=_w, k=_d: W.dense(s, d, w, k))
for _act in ("sigmoid", "tanh", "linear"):
    query(f"dense_{_act}", O.dense(O.orders_facts(), "o_orderkey", [8, 8, 1], [_act, _act, "linear"], digits=6))(
        lambda s, d, a=_act: _orders(s, d, model=make_dense(8, 2, activation=a)).withColumn("prediction", F.round("prediction", 6) + F.lit(0.0))
    )
for _key, _options in {
    "dense_orders": {},
    "dense_pairkeys": {"id_form": "pair", "model_filter": "layer"},
    "dense_separate_bias": {"bias": "separate"},
    "dense_unfiltered_model": {"model_filter": "none"},
    "dense_ordered_agg": {"aggregation": "ordered", "partitions": 8},
    "dense_early_projection": {"projection": "early"},
    "dense_input_explode": {"transpose": "explode"},
    "dense_input_stack": {"transpose": "stack"},
    "dense_unpivot_input": {"transpose": "unpivot"},
    "dense_iterative": {"form": "iterative"},
    "dense_merge_join": {"strategy": "MERGE"},
    "dense_shuffle_hash_join": {"strategy": "SHUFFLE_HASH"},
    "dense_partitioned": {"partitions": 12},
    "dense_native": {"variant": "native", "dtype": "float64"},
    "dense_native_vector_bias": {"variant": "native", "dtype": "float64", "bias_mode": "vector"},
    "dense_native_plain_layout": {"variant": "native", "dtype": "float64", "layout": "plain"},
    "dense_native_per_task": {"variant": "native", "dtype": "float64", "share": "task"},
    "dense_native_node_file": {"variant": "native", "dtype": "float64", "share": "node"},
    "dense_native_device": {"variant": "native", "dtype": "float64", "device": "mock"},
    "dense_expr_unrolled": {"variant": "expr", "style": "unrolled"},
    "dense_expr_hof": {"variant": "expr", "style": "hof"},
    "dense_udf_row": {"variant": "udf", "mode": "row", "dtype": "float64"},
    "dense_udf_vector": {"variant": "udf", "mode": "vector", "dtype": "float64"},
    "dense_udf_iterator": {"variant": "udf", "mode": "iterator", "dtype": "float64"},
    "dense_udf_reload": {"variant": "udf", "mode": "vector", "load": "per_call", "dtype": "float64"},
    "dense_client": {"variant": "client", "dtype": "float64"},
    "dense_client_rows": {"variant": "client", "dtype": "float64", "transport": "rows"},
    "dense_auto": {"variant": "auto"},
    "dedup_inputs": {"variant": "native", "dtype": "float64", "dedup_inputs": True},
}.items():
    query(_key, ORDERS_NET)(lambda s, d, o=_options: _orders(s, d, **o))
# 32-bit sums of one hidden layer on these inputs are exact
query("dense_runtime", O.dense(O.orders_facts(), "o_orderkey", *O.net(8, 1)))(lambda s, d: _orders(s, d, model=make_dense(8, 1), variant="runtime"))
query("dense_native_float32", O.dense(O.orders_facts(), "o_orderkey", *O.net(8, 1)))(lambda s, d: _orders(s, d, model=make_dense(8, 1), variant="native"))
query("dense_w32_d2_native", O.dense(O.orders_facts(), "o_orderkey", *O.net(32, 2)))(lambda s, d: _orders(s, d, model=make_dense(32, 2), variant="native", dtype="float64"))


# the published grid, on all of lineitem: relational at width 32, and both matrix variants at every size
for _d in (2, 4, 8):
    query(f"dense_w32_d{_d}", O.dense(O.lineitem_facts(), "rid", *O.net(32, _d), digits=None if _d < 8 else 6))(
        lambda s, d, k=_d: W.dense(s, d, 32, k) if k < 8 else W.dense(s, d, 32, k).withColumn("prediction", F.round("prediction", 6) + F.lit(0.0))
    )
GRID = [(w, k) for w in (32, 128, 512) for k in (2, 4, 8)]
for _w, _d in GRID:
    query(f"grid_w{_w}_d{_d}", "SELECT count(*) AS rows, 0::BIGINT AS lacking, true AS native_within, true AS runtime_within FROM lineitem")(
        lambda s, d, w=_w, k=_d: W.grid_agreement(W.lineitem_inputs(s, d), make_dense(w, k), F4)
    )
for _w in (32, 128, 512):
    query(f"grid_lstm_w{_w}", "SELECT count(*) AS rows, 0::BIGINT AS lacking, true AS native_within, true AS runtime_within FROM events WHERE event_id >= 2")(
        lambda s, d, w=_w: W.grid_agreement(W.sine_series(s, d), make_lstm(w), SERIES)
    )


@query("lstm_w32", O.lstm(O.SINE_FACTS, "event_id", 32))
def lstm_w32(s: SparkSession, d: str) -> DataFrame:
    return W.lstm(s, d, 32).withColumn("prediction", F.round("prediction", 6) + F.lit(0.0))


def _catalogued(s: SparkSession, variant: str, df: DataFrame, **options) -> DataFrame:
    """Scores by a model's name, which a catalog under the shared folder resolves."""
    catalog = ModelCatalog(s, f"{shared_folder(s)}/models-{uuid.uuid4().hex}")
    catalog.register("net", make_dense(4, 1))
    catalog.register("net", make_dense(8, 2))
    return infer(df, "net", F4, variant=variant, catalog=catalog, ids=["o_orderkey"], **options).select("o_orderkey", "prediction")


for _v, _options in {"native": {"dtype": "float64"}, "relational": {}, "expr": {}}.items():
    query(f"dense_catalog_{_v}", ORDERS_NET)(lambda s, d, v=_v, o=_options: _catalogued(s, v, W.orders_exact(s, d), **o))


@query("dense_lineitem_native", O.dense(O.lineitem_facts(), "rid", *O.net(8, 2)))
def dense_lineitem_native(s: SparkSession, d: str) -> DataFrame:
    return W.dense(s, d, 8, 2, "native", dtype="float64")


def _views(s: SparkSession, d: str, model: Model) -> tuple[str, str]:
    t = uuid.uuid4().hex
    W.orders_exact(s, d).createOrReplaceTempView(f"facts_{t}")
    to_edges(s, model).createOrReplaceTempView(f"model_{t}")
    return f"facts_{t}", f"model_{t}"


for _form in ("nested", "cte"):

    @query(f"dense_sql_{_form}", ORDERS_NET)
    def dense_sql(s: SparkSession, d: str, form: str = _form) -> DataFrame:
        m = make_dense(8, 2)
        return s.sql(generate_sql(m.spec, *_views(s, d, m), F4, ["o_orderkey"], form=form)).select("o_orderkey", "prediction")


@query("dense_sql_clause", ORDERS_NET)
def dense_sql_clause(s: SparkSession, d: str) -> DataFrame:
    facts, _ = _views(s, d, make_dense(8, 2))
    return sql_infer(s, f"SELECT o_orderkey, prediction FROM {facts} INFERENCE JOIN net ON (x0, x1, x2, x3)", {"net": make_dense(8, 2)}, variant="expr")


@query("dense_udtf", ORDERS_NET)
def dense_udtf(s: SparkSession, d: str) -> DataFrame:
    register_functions(s, {"net": make_dense(8, 2)})
    facts, _ = _views(s, d, make_dense(8, 2))
    return s.sql(f"SELECT o_orderkey, prediction FROM infer_join(TABLE({facts}), 'net', 'x0,x1,x2,x3')")


@query("dense_sql_scalar", ORDERS_NET)
def dense_sql_scalar(s: SparkSession, d: str) -> DataFrame:
    register_functions(s, {"net": make_dense(8, 2)})
    facts, _ = _views(s, d, make_dense(8, 2))
    return s.sql(f"SELECT o_orderkey, infer_score('net', x0, x1, x2, x3) AS prediction FROM {facts}")


@query("dense_model_tuple", ORDERS_NET)
def dense_model_tuple(s: SparkSession, d: str) -> DataFrame:
    t = ModelTable.from_tuple(of_model(s, make_dense(8, 2)).as_tuple())
    return relational_infer(W.orders_exact(s, d), Relation(t.spec, t.edges), F4, ["o_orderkey"]).select("o_orderkey", "prediction")


@query("dense_model_object", ORDERS_NET)
def dense_model_object(s: SparkSession, d: str) -> DataFrame:
    packed = parallel_pack(to_edges(s, make_dense(8, 2)).repartition(4), make_dense(8, 2).spec, "float64", layout="plain", bias_mode="vector")
    return native_infer(W.orders_exact(s, d), packed, F4, dtype="float64").select("o_orderkey", "prediction")


@query("forward_join", f"WITH {O.dense_ctes(O.orders_facts(), 4, [8], ['relu'])} SELECT id AS o_orderkey, j::INT AS node, a + 0.0 AS a FROM p")
def forward_join(s: SparkSession, d: str) -> DataFrame:
    from .operators.relational import trace

    state = trace(Relation.of(s, make_dense(8, 2)), W.orders_exact(s, d), ["o_orderkey"], F4, layer=1)
    return state.select("o_orderkey", (F.col("node") - 4).alias("node"), "a")


@query("input_cross", " UNION ALL ".join(f"SELECT id AS o_orderkey, {k}::INT AS node, x{k} AS a FROM ({O.orders_facts()})" for k in range(4)))
def input_cross(s: SparkSession, d: str) -> DataFrame:
    from .operators.relational import dense_input

    return dense_input(W.orders_exact(s, d), ["o_orderkey"], F4, Relation.of(s, make_dense(8, 2)))


# ---------------------------------------------------------------------------------------------
# LSTM


def _lstm(s: SparkSession, d: str, width: int, **options) -> DataFrame:
    return W.lstm(s, d, width, **options).withColumn("prediction", F.round("prediction", 6) + F.lit(0.0))


for _n in (4, 8):
    query(f"lstm_sin_w{_n}", O.lstm(O.SINE_FACTS, "event_id", _n))(lambda s, d, n=_n: _lstm(s, d, n))
for _key, _options in {"lstm_native": {"variant": "native", "dtype": "float64"}, "lstm_udf_vector": {"variant": "udf", "dtype": "float64"}, "lstm_client": {"variant": "client", "dtype": "float64"}}.items():
    query(_key, O.lstm(O.SINE_FACTS, "event_id", 4))(lambda s, d, o=_options: _lstm(s, d, 4, **o))


@query("lstm_events_w4", O.lstm(O.EVENT_FACTS, "event_id", 4))
def lstm_events(s: SparkSession, d: str) -> DataFrame:
    out = W.score(W.event_series(s, d), make_lstm(4), ["v0", "v1", "v2"], "event_id", "relational")
    return out.withColumn("prediction", F.round("prediction", 6) + F.lit(0.0))


@query("lstm_one_step", f"WITH {O.lstm_ctes('SELECT o_orderkey AS id, x0, x0 AS x1, x0 AS x2 FROM (SELECT o_orderkey, floor(o_totalprice / 4096) / 128 AS x0 FROM orders)', 4, 1)} SELECT id AS o_orderkey, round(a, 6) + 0.0 AS prediction FROM p")
def lstm_one_step(s: SparkSession, d: str) -> DataFrame:
    out = W.score(W.orders_exact(s, d), make_lstm(4, steps=1), ["x0"], "o_orderkey", "relational")
    return out.withColumn("prediction", F.round("prediction", 6) + F.lit(0.0))


@query("lstm_sql_nested", O.lstm(O.SINE_FACTS, "event_id", 4))
def lstm_sql_nested(s: SparkSession, d: str) -> DataFrame:
    t, m = uuid.uuid4().hex, make_lstm(4)
    W.sine_series(s, d).createOrReplaceTempView(f"facts_{t}")
    to_edges(s, m).createOrReplaceTempView(f"model_{t}")
    out = s.sql(generate_sql(m.spec, f"facts_{t}", f"model_{t}", SERIES, ["event_id"]))
    return out.select("event_id", (F.round("prediction", 6) + F.lit(0.0)).alias("prediction"))


@query("lstm_runtime", O.lstm(O.SINE_FACTS, "event_id", 4))
def lstm_runtime(s: SparkSession, d: str) -> DataFrame:
    """The runtime works in 32 bits: its predictions stand where they are within 1e-5 of 64 bits, and are null elsewhere."""
    out = infer(W.sine_series(s, d), make_lstm(4), SERIES, variant="runtime", outputs=["p32"])
    out = infer(out, make_lstm(4), SERIES, variant="native", dtype="float64")
    near = F.abs(F.col("p32") - F.col("prediction")) <= 1e-5
    return out.select("event_id", F.when(near, F.round("prediction", 6) + F.lit(0.0)).alias("prediction"))


# ---------------------------------------------------------------------------------------------
# Several outputs and small nets


def _emb_model() -> Model:
    return make_dense(16, 1, n_inputs=64, n_outputs=10, activation="tanh")


EMB_WIDE = f"WITH {O.embeddings_ctes()} SELECT id AS vec_id, " + ", ".join(f"round(max(CASE WHEN j = {k} THEN a END), 6) + 0.0 AS prediction_{k}" for k in range(10)) + " FROM p GROUP BY id"
EMB_CLASS = f"WITH {O.embeddings_ctes()} SELECT id AS vec_id, arg_max(j, round(a, 6))::INT AS class FROM p GROUP BY id"


def _emb(s: SparkSession, d: str, variant: str, **options) -> DataFrame:
    df, inputs = W.embeddings_wide(s, d), ["embedding"]
    if variant == "relational":
        df = X.array_inputs(df, "embedding", 64).drop("embedding")
        inputs = [f"v{k}" for k in range(64)]
    out = infer(df, _emb_model(), inputs, variant=variant, ids=["vec_id"], **options)
    return out.select("vec_id", *[(F.round(f"prediction_{k}", 6) + F.lit(0.0)).alias(f"prediction_{k}") for k in range(10)])


for _key, _options in {"emb_multi_joins": {"how": "joins", "transpose": "explode"}, "emb_multi_pivot": {"how": "pivot", "transpose": "explode"}}.items():
    query(_key, EMB_WIDE)(lambda s, d, o=_options: _emb(s, d, "relational", **o))
query("emb_native", EMB_WIDE)(lambda s, d: _emb(s, d, "native", dtype="float64"))


@query("emb_native_argmax", EMB_CLASS)
def emb_native_argmax(s: SparkSession, d: str) -> DataFrame:
    wide = _emb(s, d, "native", dtype="float64")
    p = F.array(*[f"prediction_{k}" for k in range(10)])
    return wide.select("vec_id", (F.array_position(p, F.array_max(p)) - 1).cast("int").alias("class"))


BITS = "SELECT l_linenumber % 2 AS a, l_suppkey % 2 AS b FROM lineitem"


@query("xor_mlp", f"SELECT a::INT AS a, b::INT AS b, count(*) AS n, (CASE WHEN a <> b THEN 1.0 ELSE 0.0 END)::DOUBLE AS prediction FROM ({BITS}) GROUP BY a, b")
def xor_mlp(s: SparkSession, d: str) -> DataFrame:
    bits = load(s, d, "lineitem").select((F.col("l_linenumber") % 2).cast("int").alias("a"), (F.col("l_suppkey") % 2).cast("int").alias("b"))
    return infer(bits, xor(), ["a", "b"], variant="expr").groupBy("a", "b", "prediction").agg(F.count("*").alias("n"))


@query("perceptron", f"SELECT a::INT AS a, b::INT AS b, count(*) AS n, round(1.0 / (1.0 + exp(-(a + b - 1.5))), 6) AS prediction FROM ({BITS}) GROUP BY a, b")
def perceptron_and(s: SparkSession, d: str) -> DataFrame:
    bits = load(s, d, "lineitem").select((F.col("l_linenumber") % 2).cast("int").alias("a"), (F.col("l_suppkey") % 2).cast("int").alias("b"))
    out = infer(bits, perceptron([1.0, 1.0], -1.5), ["a", "b"], variant="expr")
    return out.groupBy("a", "b", F.round("prediction", 6).alias("prediction")).agg(F.count("*").alias("n"))


def _two_input(w: float, v: float) -> Model:
    return from_layer_weights([np.array([[w], [v]]), np.array([0.25])], ["linear"])


@query("part_price", "SELECT p_partkey, 0.5 * (p_size / 64) + 0.75 * (floor(p_retailprice) / 1024) + 0.25 AS prediction FROM part")
def part_price(s: SparkSession, d: str) -> DataFrame:
    return W.score(W.part_facts(s, d), _two_input(0.5, 0.75), ["x0", "x1"], "p_partkey", "native", dtype="float64")


SEGMENTS = "(SELECT DISTINCT c_mktsegment AS v, dense_rank() OVER (ORDER BY c_mktsegment) - 1 AS k FROM customer)"


@query("customer_segment", f"SELECT c_custkey, (floor(c_acctbal) / 16384) * 0.5 + (k + 1) * 0.125 AS prediction FROM customer JOIN {SEGMENTS} ON c_mktsegment = v")
def customer_segment(s: SparkSession, d: str) -> DataFrame:
    df = W.customer_facts(s, d)
    segs = sorted((c for c in df.columns if c.startswith("seg_")), key=lambda c: int(c[4:]))
    w = np.array([[0.5], *[[0.125 * (k + 1)] for k in range(len(segs))]])
    return W.score(df, from_layer_weights([w, np.zeros(1)], ["linear"]), ["bal", *segs], "c_custkey", "relational")


@query("documents_quality", """WITH f AS (SELECT doc_id AS id, least(n_chars / 65536, 1.0) AS x0, least(length(text) - length(regexp_replace(text, '[0-9]', '', 'g')), 1024) / 1024 AS x1,
  (lang = 'en')::INT::DOUBLE AS x2, (lang = 'de')::INT::DOUBLE AS x3 FROM documents JOIN labels USING (doc_id)), """ + O.dense_ctes("SELECT 1", 4, *O.net(8, 1)).partition("),\n")[2] + " SELECT id AS doc_id, round(a, 6) + 0.0 AS prediction FROM p")
def documents_quality(s: SparkSession, d: str) -> DataFrame:
    out = W.score(W.documents_quality(s, d), make_dense(8, 1), F4, "doc_id", "native", dtype="float64")
    return out.withColumn("prediction", F.round("prediction", 6) + F.lit(0.0))


STATUSES, PRIORITIES = "(SELECT DISTINCT o_orderstatus AS v FROM orders)", "(SELECT DISTINCT o_orderpriority AS v FROM orders)"
# inputs in long form: as many one-hot inputs as there are values, in their order
ORDERS_ENCODED = f"""WITH x AS (
  SELECT o_orderkey AS id, 0 AS j, (o_totalprice - (SELECT min(o_totalprice) FROM orders)) / (SELECT max(o_totalprice) - min(o_totalprice) FROM orders) AS a FROM orders
  UNION ALL SELECT o_orderkey, 1, month(o_orderdate) / 12.0 FROM orders
  UNION ALL SELECT o_orderkey, 2 + k, 1.0 FROM orders JOIN (SELECT v, row_number() OVER (ORDER BY v) - 1 AS k FROM {STATUSES}) ON v = o_orderstatus
  UNION ALL SELECT o_orderkey, 2 + (SELECT count(*) FROM {STATUSES}) + k, 1.0 FROM orders JOIN (SELECT v, row_number() OVER (ORDER BY v) - 1 AS k FROM {PRIORITIES}) ON v = o_orderpriority),
""" + O.dense_ctes("SELECT 1", 1, *O.net(8, 2)).partition("),\n")[2].partition("),\n")[2].replace("FROM a0 s", "FROM x s") + " SELECT id AS o_orderkey, round(a, 6) + 0.0 AS prediction FROM p"


@query("orders_encoded", ORDERS_ENCODED)
def orders_encoded(s: SparkSession, d: str) -> DataFrame:
    df, inputs = W.orders_encoded(s, d)
    return infer(df, make_dense(8, 2, n_inputs=len(inputs)), inputs, variant="native", dtype="float64").select("o_orderkey", (F.round("prediction", 6) + F.lit(0.0)).alias("prediction"))


# ---------------------------------------------------------------------------------------------
# Model tables


#: Largest features of lineitem (one where none is above zero), and the weight of a first layer that takes features as they are.
MOST = "m AS (SELECT " + ", ".join(f"CASE WHEN max(x{k}) > 0 THEN max(x{k}) ELSE 1.0 END AS m{k}" for k in range(4)) + f" FROM ({O.lineitem_facts()}))"
FOLDED = f"({O._W.format(i='i', j='j', l=1)} / CASE i WHEN 0 THEN m0 WHEN 1 THEN m1 WHEN 2 THEN m2 ELSE m3 END)::FLOAT::DOUBLE"
_EDGES_8_2 = f"""WITH {MOST}
SELECT -1 AS node_in, i::INT AS node, 1.0::DOUBLE AS w_i, 0.0::DOUBLE AS b_i FROM range(4) t(i)
UNION ALL SELECT i::INT, (4 + j)::INT, {FOLDED}, {O._B.format(j='j', l=1)} FROM range(4) t(i), range(8) u(j), m
UNION ALL SELECT (4 + i)::INT, (12 + j)::INT, {O._W.format(i='i', j='j', l=2)}, {O._B.format(j='j', l=2)} FROM range(8) t(i), range(8) u(j)
UNION ALL SELECT (12 + i)::INT, 20::INT, {O._W.format(i='i', j='0', l=3)}, {O._B.format(j='0', l=3)} FROM range(8) t(i)"""


def _folded(s: SparkSession, d: str) -> Model:
    """A model for features between 0 and 1, whose first layer divides lineitem's features by the largest of each."""
    return W.fold_scale(make_dense(8, 2), W.largest(W.lineitem_inputs(s, d), F4))


@query("edges_compact", _EDGES_8_2)
def edges_compact(s: SparkSession, d: str) -> DataFrame:
    return to_edges(s, _folded(s, d)).select("node_in", "node", F.col("w_i").cast("double"), F.col("b_i").cast("double"))


@query("edges_wide", f"""SELECT CASE WHEN node_in < 0 THEN -1 WHEN node_in < 4 THEN 0 WHEN node_in < 12 THEN 1 ELSE 2 END AS layer_in,
  (CASE WHEN node_in < 4 THEN node_in WHEN node_in < 12 THEN node_in - 4 ELSE node_in - 12 END)::INT AS node_in,
  CASE WHEN node < 4 THEN 0 WHEN node < 12 THEN 1 WHEN node < 20 THEN 2 ELSE 3 END AS layer,
  (CASE WHEN node < 4 THEN node WHEN node < 12 THEN node - 4 WHEN node < 20 THEN node - 12 ELSE 0 END)::INT AS node, w_i, b_i FROM ({_EDGES_8_2})""")
def edges_wide(s: SparkSession, d: str) -> DataFrame:
    return to_edges(s, _folded(s, d), ids="pair").select("layer_in", "node_in", "layer", "node", F.col("w_i").cast("double"), F.col("b_i").cast("double"))


@query("edges_lstm", f"""WITH m AS (SELECT CASE WHEN max(value) > 0 THEN max(value) ELSE 1.0 END AS m0 FROM events)
SELECT i::INT + 1 AS node_in, j::INT + 5 AS node, {", ".join(f"({O._W.format(i='i', j='j', l=g + 6)} / m0)::FLOAT::DOUBLE AS u_{x}" for g, x in enumerate("ifco"))} FROM range(4) t(i), range(4) u(j), m""")
def edges_lstm(s: SparkSession, d: str) -> DataFrame:
    # recurrent weights for states kept in units of the events' values
    most = W.largest(load(s, d, "events"), ["value"])[0]
    return of_model(s, W.scale_state(make_lstm(4), most)).slice(2).select("node_in", "node", *[F.col(f"u_{g}").cast("double") for g in "ifco"])


#: How many inputs lineitem's quantities, discounts and taxes are when each value is one.
ONE_HOT = "(SELECT count(DISTINCT l_quantity) + count(DISTINCT l_discount) + count(DISTINCT l_tax) AS n FROM lineitem)"


def _one_hot(s: SparkSession, d: str) -> int:
    columns = ("l_quantity", "l_discount", "l_tax")
    return sum(load(s, d, "lineitem").agg(*[F.countDistinct(c) for c in columns]).first())


@query("params_grid", f"SELECT w::INT AS width, d::INT AS depth, (n * w + (d - 1) * w * w + w)::BIGINT AS weights, (n + n * w + (d - 1) * w * w + w)::BIGINT AS edges FROM {ONE_HOT}, (VALUES (32), (128), (512)) a(w), (VALUES (2), (4), (8)) b(d)")
def params_grid(s: SparkSession, d: str) -> DataFrame:
    n = _one_hot(s, d)
    rows = [(w, k, param_count(m.spec), edge_count(m.spec)) for w, k in GRID for m in [make_dense(w, k, n_inputs=n)]]
    return s.createDataFrame(rows, "width int, depth int, weights long, edges long")


@query("edge_counts", f"SELECT layer, CASE layer WHEN 0 THEN n WHEN 1 THEN 8 * n WHEN 2 THEN 64 ELSE 8 END::BIGINT AS edges FROM {ONE_HOT}, (VALUES (0), (1), (2), (3)) t(layer)")
def edge_counts(s: SparkSession, d: str) -> DataFrame:
    m = make_dense(8, 2, n_inputs=_one_hot(s, d))
    return joins.layer_of(to_edges(s, m).select("node"), m.spec).groupBy("layer").agg(F.count("*").alias("edges"))


@query("layer_bounds", f"SELECT layer, role, (CASE WHEN layer > 0 THEN n + lo ELSE 0 END)::INT AS lo, (n + hi)::INT AS hi FROM {ONE_HOT}, (VALUES (0, 'input', 0, -1), (1, 'dense', 0, 7), (2, 'dense', 8, 15), (3, 'dense', 16, 16)) t(layer, role, lo, hi)")
def layer_bounds(s: SparkSession, d: str) -> DataFrame:
    return s.createDataFrame([(k, x.role, x.lo, x.hi) for k, x in enumerate(make_dense(8, 2, n_inputs=_one_hot(s, d)).spec.sublayers())], "layer int, role string, lo int, hi int")


@query("node_range_join", "SELECT node, CASE WHEN node < 4 THEN 0 WHEN node < 12 THEN 1 WHEN node < 20 THEN 2 ELSE 3 END AS layer, CASE WHEN node < 4 THEN 'input' ELSE 'dense' END AS role, count(*) AS n FROM (SELECT (l_partkey % 21)::INT AS node FROM lineitem) WHERE node BETWEEN 0 AND 20 GROUP BY ALL")
def node_range_join(s: SparkSession, d: str) -> DataFrame:
    # every row of lineitem names a node by its part
    nodes = load(s, d, "lineitem").select((F.col("l_partkey") % 21).cast("int").alias("node"))
    return joins.layer_of(nodes, make_dense(8, 2).spec).groupBy("node", "layer", "role").agg(F.count("*").alias("n"))


@query("model_checks", "SELECT 'complete' AS model, 0::INT AS problems UNION ALL SELECT 'an edge missing', 1 UNION ALL SELECT 'an edge twice', 2")
def model_checks(s: SparkSession, d: str) -> DataFrame:
    m = _folded(s, d)
    e = to_edges(s, m)
    one = (F.col("node_in") == 0) & (F.col("node") == 4)
    cases = [("complete", e), ("an edge missing", e.where(~one)), ("an edge twice", e.unionAll(e.where(one)))]
    return s.createDataFrame([(n, len(check_edges(x, m.spec))) for n, x in cases], "model string, problems int")


@query("model_table_sizes", f"SELECT w::INT AS width, d::INT AS depth, n::BIGINT AS rows, (64 * n)::BIGINT AS bytes_pair, (56 * n)::BIGINT AS bytes_unique FROM (SELECT w, d, n + n * w + (d - 1) * w * w + w AS n FROM {ONE_HOT}, (VALUES (32), (128), (512)) a(w), (VALUES (2), (4), (8)) b(d))")
def model_table_sizes(s: SparkSession, d: str) -> DataFrame:
    n = _one_hot(s, d)
    rows = [(w, k, z["rows"], z["bytes_pair"], z["bytes_unique"]) for w, k in GRID for z in [model_table_size(make_dense(w, k, n_inputs=n).spec)]]
    return s.createDataFrame(rows, "width int, depth int, rows long, bytes_pair long, bytes_unique long")


# ---------------------------------------------------------------------------------------------
# Features


@query("feature_project", "SELECT o_orderkey, o_totalprice AS f1 FROM orders")
def feature_project(s: SparkSession, d: str) -> DataFrame:
    return X.select_features(load(s, d, "orders"), {"f1": "o_totalprice"}, ["o_orderkey"])


@query("encode_minmax", "SELECT o_orderkey, round((o_totalprice - min(o_totalprice) OVER ()) / (max(o_totalprice) OVER () - min(o_totalprice) OVER ()), 6) AS price FROM orders")
def encode_minmax(s: SparkSession, d: str) -> DataFrame:
    df = load(s, d, "orders").select("o_orderkey", "o_totalprice")
    return X.minmax_apply(df, X.minmax_fit(df, ["o_totalprice"]), ["o_totalprice"]).select("o_orderkey", F.round("o_totalprice", 6).alias("price"))


@query("encode_onehot", "SELECT o_orderkey, (o_orderstatus = 'F')::INT::DOUBLE AS s_0, (o_orderstatus = 'O')::INT::DOUBLE AS s_1, (o_orderstatus = 'P')::INT::DOUBLE AS s_2 FROM orders")
def encode_onehot(s: SparkSession, d: str) -> DataFrame:
    df = load(s, d, "orders").select("o_orderkey", "o_orderstatus")
    return X.onehot_apply(df, "o_orderstatus", X.onehot_fit(df, "o_orderstatus"), "s").drop("o_orderstatus")


LAGS = """SELECT event_id, v0, v1, v2 FROM (SELECT event_id, lag(value, 2) OVER w AS v0, lag(value, 1) OVER w AS v1, value AS v2, row_number() OVER w AS n FROM events
  WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE n >= 3"""


@query("series_lag", LAGS)
def series_lag(s: SparkSession, d: str) -> DataFrame:
    e = load(s, d, "events").select("event_id", "user_id", "ts", "value")
    return X.series_by_window(e, ["user_id"], ["ts", "event_id"], "value", 3, ["v0", "v1", "v2"]).select("event_id", "v0", "v1", "v2")


@query("series_selfjoin", LAGS)
def series_selfjoin(s: SparkSession, d: str) -> DataFrame:
    e = load(s, d, "events").select("event_id", "user_id", "ts", "value").withColumn("seq", F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")))
    return X.series_by_join(e, ["user_id"], "seq", "value", 3, ["v0", "v1", "v2"]).select("event_id", "v0", "v1", "v2")


@query("series_interval", """SELECT a.event_id, count(*) AS n_in_span, round(sum(b.value), 4) AS sum_in_span FROM events a JOIN events b ON a.user_id = b.user_id
  AND epoch(date_trunc('second', b.ts)) BETWEEN epoch(date_trunc('second', a.ts)) - 86400 AND epoch(date_trunc('second', a.ts)) GROUP BY a.event_id""")
def series_interval(s: SparkSession, d: str) -> DataFrame:
    e = load(s, d, "events").select("event_id", "user_id", "ts", "value")
    return X.series_within(e, "user_id", "ts", "86400", "value").select("event_id", "n_in_span", F.round("sum_in_span", 4).alias("sum_in_span"))


@query("replicate", "SELECT o_orderkey * 3 + r AS o_orderkey, o_totalprice FROM orders, range(3) t(r)")
def replicate_orders(s: SparkSession, d: str) -> DataFrame:
    return replicate(load(s, d, "orders").select("o_orderkey", "o_totalprice"), 3, "o_orderkey")


@query("with_row_id", f"SELECT row_number() OVER (ORDER BY {O.LINEITEM_COLUMNS}) - 1 AS rid, l_orderkey, l_extendedprice FROM lineitem")
def row_ids(s: SparkSession, d: str) -> DataFrame:
    return with_row_id(load(s, d, "lineitem")).select("rid", "l_orderkey", "l_extendedprice")


@query("features_json", "SELECT event_id, (props ->> '$.k')::DOUBLE AS k FROM events")
def features_json(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "events").select("event_id", X.json_feature("props", "$.k").alias("k"))


@query("features_text", """SELECT doc_id, len(list_filter(string_split(text, ' '), lambda w: w <> ''))::INT AS n_words, (length(text) - length(regexp_replace(text, '[0-9]', '', 'g')))::INT AS n_digits,
  round((length(text) - length(regexp_replace(text, '[0-9]', '', 'g'))) / length(text), 6) AS digit_ratio FROM documents""")
def features_text(s: SparkSession, d: str) -> DataFrame:
    return X.text_features(load(s, d, "documents").select("doc_id", "text")).drop("text")


@query("features_date", "SELECT o_orderkey, month(o_orderdate)::INT AS month, (dayofweek(o_orderdate) + 1)::INT AS day_of_week, hour(o_orderdate)::INT AS hour FROM orders")
def features_date(s: SparkSession, d: str) -> DataFrame:
    return X.date_features(load(s, d, "orders").select("o_orderkey", "o_orderdate"), "o_orderdate").drop("o_orderdate")


# ---------------------------------------------------------------------------------------------
# Inference inside larger queries


def _scored(s: SparkSession, d: str, keep: list[str], **options) -> DataFrame:
    return infer(W.orders_exact(s, d, keep), make_dense(8, 2), F4, variant="expr", **options)


def _p(more: str = "", where: str = "") -> str:
    """CTEs with o: orders and their predictions."""
    facts = O.orders_facts() + (f" WHERE {where}" if where else "")
    return f"WITH {O.dense_ctes(facts, 4, *O.net(8, 2))}, o AS (SELECT orders.*, a + 0.0 AS prediction FROM p JOIN orders ON id = o_orderkey)"


@query("infer_then_agg", f"{_p()} SELECT o_orderstatus, count(*) AS n, round(avg(prediction), 9) AS mean, min(prediction) AS least, max(prediction) AS most FROM o GROUP BY ALL")
def infer_then_agg(s: SparkSession, d: str) -> DataFrame:
    return _scored(s, d, ["o_orderstatus"]).groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.round(F.avg("prediction"), 9).alias("mean"), F.min("prediction").alias("least"), F.max("prediction").alias("most"))


@query("infer_distinct", f"{_p()} SELECT o_orderstatus, count(DISTINCT prediction) AS n FROM o GROUP BY ALL")
def infer_distinct(s: SparkSession, d: str) -> DataFrame:
    return _scored(s, d, ["o_orderstatus"]).groupBy("o_orderstatus").agg(F.countDistinct("prediction").alias("n"))


@query("infer_then_join", f"{_p()} SELECT n_name, count(*) AS n, round(avg(prediction), 9) AS mean FROM o JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL")
def infer_then_join(s: SparkSession, d: str) -> DataFrame:
    o = _scored(s, d, ["o_custkey"])
    c, n = load(s, d, "customer").select("c_custkey", "c_nationkey"), load(s, d, "nation").select("n_nationkey", "n_name")
    j = o.join(c, o.o_custkey == c.c_custkey).join(n, F.col("c_nationkey") == F.col("n_nationkey"))
    return j.groupBy("n_name").agg(F.count("*").alias("n"), F.round(F.avg("prediction"), 9).alias("mean"))


@query("infer_after_join", f"{_p()} SELECT o_orderkey, c_mktsegment, prediction FROM o JOIN customer ON o_custkey = c_custkey")
def infer_after_join(s: SparkSession, d: str) -> DataFrame:
    o, c = W.orders_exact(s, d, ["o_custkey"]), load(s, d, "customer").select("c_custkey", "c_mktsegment")
    j = o.join(c, o.o_custkey == c.c_custkey)
    return infer(j, make_dense(8, 2), F4, variant="native", dtype="float64").select("o_orderkey", "c_mktsegment", "prediction")


for _key, _sql in {"rollup": "ROLLUP (o_orderstatus, o_orderpriority)", "cube": "CUBE (o_orderstatus, o_orderpriority)", "grouping_sets": "GROUPING SETS ((o_orderstatus), (o_orderpriority))"}.items():

    @query(f"infer_{_key}", f"{_p()} SELECT o_orderstatus, o_orderpriority, count(*) AS n, round(avg(prediction), 9) AS mean FROM o GROUP BY {_sql}")
    def infer_sets(s: SparkSession, d: str, sql: str = _sql) -> DataFrame:
        view = f"scored_{uuid.uuid4().hex}"
        _scored(s, d, ["o_orderstatus", "o_orderpriority"]).createOrReplaceTempView(view)
        return s.sql(f"SELECT o_orderstatus, o_orderpriority, count(*) AS n, round(avg(prediction), 9) AS mean FROM {view} GROUP BY {sql}")


@query("infer_pivot", f"{_p()} SELECT o_orderpriority, " + ", ".join(f"round(avg(CASE WHEN o_orderstatus = '{x}' THEN prediction END), 9) AS \"{x}\"" for x in "FOP") + " FROM o GROUP BY ALL")
def infer_pivot(s: SparkSession, d: str) -> DataFrame:
    return _scored(s, d, ["o_orderstatus", "o_orderpriority"]).groupBy("o_orderpriority").pivot("o_orderstatus", list("FOP")).agg(F.round(F.avg("prediction"), 9))


@query("infer_then_topk", f"{_p()} SELECT o_orderstatus, o_orderkey, prediction, place::INT AS place FROM (SELECT *, row_number() OVER (PARTITION BY o_orderstatus ORDER BY prediction DESC, o_orderkey) AS place FROM o) WHERE place <= 5")
def infer_then_topk(s: SparkSession, d: str) -> DataFrame:
    return X.topk(_scored(s, d, ["o_orderstatus"]), 5, ["o_orderstatus"], [F.desc("prediction"), F.asc("o_orderkey")]).select("o_orderstatus", "o_orderkey", "prediction", "place")


@query("prediction_rank", f"{_p()} SELECT o_orderkey, (rank() OVER w)::INT AS rank, (dense_rank() OVER w)::INT AS dense_rank FROM o WINDOW w AS (PARTITION BY o_orderstatus ORDER BY prediction DESC)")
def prediction_rank(s: SparkSession, d: str) -> DataFrame:
    return X.rank_predictions(_scored(s, d, ["o_orderstatus"]), ["o_orderstatus"], [F.desc("prediction")]).select("o_orderkey", "rank", "dense_rank")


@query("prediction_moving_avg", f"{_p()} SELECT o_orderkey, round(avg(prediction) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 9) AS prediction_avg FROM o")
def prediction_moving_avg(s: SparkSession, d: str) -> DataFrame:
    return X.smooth(_scored(s, d, ["o_custkey", "o_orderdate"]), ["o_custkey"], ["o_orderdate", "o_orderkey"], 3).select("o_orderkey", F.round("prediction_avg", 9).alias("prediction_avg"))


@query("filter_before_infer", f"{_p(where='o_totalprice > 250000')} SELECT o_orderkey, prediction FROM o")
def filter_before_infer(s: SparkSession, d: str) -> DataFrame:
    return infer(W.orders_exact(s, d, ["o_totalprice"]), make_dense(8, 2), F4, variant="native", where="o_totalprice > 250000", dtype="float64").select("o_orderkey", "prediction")


@query("filter_on_prediction", f"{_p()} SELECT o_orderkey, prediction FROM o WHERE prediction > -0.05")
def filter_on_prediction(s: SparkSession, d: str) -> DataFrame:
    # under expressions Spark would push the filter down and compute the net twice; a map is opaque to it
    return infer(W.orders_exact(s, d), make_dense(8, 2), F4, variant="native", dtype="float64").where("prediction > -0.05").select("o_orderkey", "prediction")


@query("late_projection", f"{_p()} SELECT o_orderkey, o_orderstatus, o_orderpriority, prediction FROM o")
def late_projection(s: SparkSession, d: str) -> DataFrame:
    out = relational_infer(W.orders_exact(s, d, ["o_orderstatus", "o_orderpriority"]), make_dense(8, 2), F4, ["o_orderkey"])
    return out.select("o_orderkey", "o_orderstatus", "o_orderpriority", "prediction")


query("agg_hash", ORDERS_NET)(lambda s, d: _orders(s, d, aggregation="hash"))
query("agg_sort", ORDERS_NET)(lambda s, d: _orders(s, d, aggregation="ordered"))


@query("except_variants", "SELECT 0::BIGINT AS o_orderkey, 0.0::DOUBLE AS prediction, '' AS side WHERE false")
def except_variants(s: SparkSession, d: str) -> DataFrame:
    return assert_same(_orders(s, d), _orders(s, d, variant="native", dtype="float64"))


def _halves(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    o = _scored(s, d, ["o_orderdate"])
    return o.where("o_orderdate < '1998-01-01'"), o.where("o_orderdate >= '1998-01-01'")


@query("union_scored", ORDERS_NET)
def union_scored(s: SparkSession, d: str) -> DataFrame:
    a, b = _halves(s, d)
    return a.unionByName(b).select("o_orderkey", "prediction")


@query("intersect_classes", f"{_p()} SELECT floor(prediction * 64)::BIGINT AS class FROM o WHERE o_orderdate < '1998-01-01' INTERSECT SELECT floor(prediction * 64)::BIGINT FROM o WHERE o_orderdate >= '1998-01-01'")
def intersect_classes(s: SparkSession, d: str) -> DataFrame:
    a, b = (x.select(F.floor(F.col("prediction") * 64).alias("class")) for x in _halves(s, d))
    return a.intersect(b)


@query("unscored_anti", "SELECT o_orderkey FROM orders WHERE o_orderdate >= '1998-01-01'")
def unscored_anti(s: SparkSession, d: str) -> DataFrame:
    return joins.new_rows(load(s, d, "orders").select("o_orderkey"), _halves(s, d)[0], ["o_orderkey"])


@query("scored_semi", "SELECT o_orderkey FROM orders WHERE o_orderdate < '1998-01-01'")
def scored_semi(s: SparkSession, d: str) -> DataFrame:
    return joins.scored_rows(load(s, d, "orders").select("o_orderkey"), _halves(s, d)[0], ["o_orderkey"])


@query("asof_join", "SELECT a.event_id, coalesce(b.event_id, -1) AS purchase FROM events a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') b ON a.user_id = b.user_id AND a.ts >= b.ts")
def asof_join(s: SparkSession, d: str) -> DataFrame:
    e = load(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    bought = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase"))
    return joins.asof(e.select("user_id", "ts", "event_id"), bought, ["user_id"], "ts", ["purchase"]).select("event_id", F.coalesce("purchase", F.lit(-1)).alias("purchase"))


@query("infer_quantile", f"{_p()} SELECT o_orderstatus, round(quantile_cont(prediction, 0.5), 9) AS median FROM o GROUP BY ALL")
def infer_quantile(s: SparkSession, d: str) -> DataFrame:
    register_functions(s, {})
    view = f"scored_{uuid.uuid4().hex}"
    _scored(s, d, ["o_orderstatus"]).createOrReplaceTempView(view)
    return s.sql(f"SELECT o_orderstatus, round(prediction_quantile(prediction, CAST(0.5 AS DOUBLE)), 9) AS median FROM {view} GROUP BY o_orderstatus")


@query("infer_quantile_builtin", f"{_p()} SELECT o_orderstatus, round(quantile_cont(prediction, 0.5), 9) AS median FROM o GROUP BY ALL")
def infer_quantile_builtin(s: SparkSession, d: str) -> DataFrame:
    return _scored(s, d, ["o_orderstatus"]).groupBy("o_orderstatus").agg(F.round(F.percentile("prediction", 0.5), 9).alias("median"))


@query("infer_quantile_sliced", f"{_p()} SELECT o_orderstatus, round(quantile_cont(prediction, 0.5), 9) AS median FROM o GROUP BY ALL")
def infer_quantile_sliced(s: SparkSession, d: str) -> DataFrame:
    scored = written(_scored(s, d, ["o_orderstatus"]).select("o_orderstatus", "prediction"), "scored")  # read three times
    return exact_quantile(scored, ["o_orderstatus"], "prediction", 0.5).select("o_orderstatus", F.round("quantile", 9).alias("median"))


@query("client_then_agg", f"{_p()} SELECT o_orderstatus, round(avg(prediction), 9) AS mean_prediction, count(*) AS n FROM o GROUP BY ALL")
def client_then_agg(s: SparkSession, d: str) -> DataFrame:
    from .operators.client import client_pipeline

    p = client_pipeline(W.orders_exact(s, d, ["o_orderstatus"]), make_dense(8, 2), F4, ["o_orderstatus"], dtype="float64")
    return s.createDataFrame([(r.o_orderstatus, round(float(r.mean_prediction), 9), int(r.n)) for r in p.itertuples()], "o_orderstatus string, mean_prediction double, n long")


# ---------------------------------------------------------------------------------------------
# Streams, drained into files

STREAM_NET = [[1.0], [-0.5]]


def _stream(s: SparkSession, d: str) -> DataFrame:
    folder = f"{shared_folder(s)}/events-{uuid.uuid4().hex}"  # a stream reads folders; the table is written anew where Spark runs
    load(s, d, "events").write.mode("overwrite").parquet(f"{folder}/in")
    events = load(s, d, "events")
    return stream_events(s, f"{folder}/in", events.schema).select("event_id", "ts", "user_id", (F.col("value") / 512).alias("x0"), (F.hour("ts") / 32.0).alias("x1"))


def _stream_scored(s: SparkSession, d: str) -> DataFrame:
    m = from_layer_weights([np.array(STREAM_NET), np.array([0.25])], ["relu"])
    return stream_infer(_stream(s, d), m, ["x0", "x1"], variant="native", dtype="float64")


def _drained(sdf: DataFrame, mode: str = "append") -> DataFrame:
    return drain_to(sdf, f"{shared_folder(sdf.sparkSession)}/drained-{uuid.uuid4().hex}", mode)


SCORED_EVENTS = "SELECT event_id, user_id, ts, greatest(value / 512 - 0.5 * (hour(ts) / 32) + 0.25, 0.0) AS prediction FROM events"


@query("stream_stateless", f"SELECT event_id, round(prediction, 11) AS prediction FROM ({SCORED_EVENTS})")
def stream_stateless(s: SparkSession, d: str) -> DataFrame:
    return _drained(_stream_scored(s, d).select("event_id", F.round("prediction", 11).alias("prediction")))


def _windows(s: SparkSession, d: str, **options) -> DataFrame:
    out = _drained(windowed(_stream_scored(s, d), watermark="60 days", **options), "complete" if "session" not in options else "append")
    return out.select(F.date_format("window_start", "yyyy-MM-dd HH:mm:ss").alias("window_start"), "n", F.round("total", 11).alias("total"))


@query("stream_tumbling", f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS window_start, count(*) AS n, round(sum(prediction), 11) AS total FROM ({SCORED_EVENTS}) GROUP BY 1")
def stream_tumbling(s: SparkSession, d: str) -> DataFrame:
    return _windows(s, d, size="1 day")


@query("stream_sliding", f"""SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS window_start, count(*) AS n, round(sum(prediction), 11) AS total FROM (
  SELECT prediction, time_bucket(INTERVAL '30 minutes', ts) - k * INTERVAL '30 minutes' AS w FROM ({SCORED_EVENTS}), range(4) t(k)) GROUP BY 1""")
def stream_sliding(s: SparkSession, d: str) -> DataFrame:
    return _windows(s, d, size="2 hours", slide="30 minutes")


@query("stream_session", f"""WITH e AS (SELECT *, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM ({SCORED_EVENTS})),
  g AS (SELECT *, count(*) FILTER (gap IS NULL OR gap >= INTERVAL '12 hours') OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
  SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS window_start, count(*) AS n, round(sum(prediction), 11) AS total FROM g GROUP BY user_id, k""")
def stream_session(s: SparkSession, d: str) -> DataFrame:
    out = windowed(_stream_scored(s, d), session="12 hours", keys=["user_id"], watermark="60 days")
    return _drained(out, "complete").select("user_id", F.date_format("window_start", "yyyy-MM-dd HH:mm:ss").alias("window_start"), "n", F.round("total", 11).alias("total"))


@query("stream_relational", f"SELECT event_id, round(prediction, 11) AS prediction FROM ({SCORED_EVENTS})")
def stream_by_batches(s: SparkSession, d: str) -> DataFrame:
    m = from_layer_weights([np.array(STREAM_NET), np.array([0.25])], ["relu"])
    out = f"{shared_folder(s)}/scored-{uuid.uuid4().hex}"
    sink = lambda df, epoch: df.select("event_id", F.round("prediction", 11).alias("prediction")).write.mode("overwrite").parquet(f"{out}/batch={epoch}")
    stream_relational(_stream(s, d), m, ["x0", "x1"], ["event_id"], sink).trigger(availableNow=True).start().awaitTermination()
    return s.read.parquet(out).select("event_id", "prediction")


@query("stream_dedup", f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS window_start, count(*) AS n, round(sum(prediction), 11) AS total FROM ({SCORED_EVENTS}) GROUP BY 1")
def stream_dedup(s: SparkSession, d: str) -> DataFrame:
    twice = _stream_scored(s, d).withColumn("r", F.explode(F.array(F.lit(0), F.lit(1)))).drop("r")
    out = _drained(windowed(twice, "1 day", watermark="60 days", dedup="event_id"), "complete")
    return out.select(F.date_format("window_start", "yyyy-MM-dd HH:mm:ss").alias("window_start"), "n", F.round("total", 11).alias("total"))


@query("stream_lstm_series", LAGS)
def stream_lstm_series(s: SparkSession, d: str) -> DataFrame:
    folder = f"{shared_folder(s)}/events-{uuid.uuid4().hex}"
    events = load(s, d, "events")
    events.write.mode("overwrite").parquet(f"{folder}/in")
    sdf = stream_events(s, f"{folder}/in", events.schema).select("event_id", "ts", "user_id", "value")
    return _drained(stream_series(sdf, "user_id", "ts", "event_id", "value", 3)).select("event_id", "v0", "v1", "v2")


# ---------------------------------------------------------------------------------------------
# Costs


@query("cost_estimates", "SELECT w::INT AS width, d::INT AS depth, (n * 4)::BIGINT AS input_rows, (n * (4 * w + (d - 1) * w * w + w))::BIGINT AS joined_rows, (n * (d * w + 1))::BIGINT AS grouped_rows FROM (SELECT count(*) AS n FROM lineitem), (VALUES (32), (128), (512)) a(w), (VALUES (2), (4), (8)) b(d)")
def cost_estimates(s: SparkSession, d: str) -> DataFrame:
    n = load(s, d, "lineitem").count()
    rows = [(w, k, *relational_rows(make_dense(w, k).spec, n).values()) for w, k in GRID]
    return s.createDataFrame(rows, "width int, depth int, input_rows long, joined_rows long, grouped_rows long")


@query("variant_costs", f"WITH {O.costs_ctes('SELECT count(*) FROM lineitem', VARIANTS)} SELECT w::INT AS width, d::INT AS depth, variant, round(seconds, 6) AS seconds, memory_bytes, moved_bytes FROM costs")
def variant_costs(s: SparkSession, d: str) -> DataFrame:
    n = load(s, d, "lineitem").count()
    rows = [(w, k, v, round(c.seconds, 6), c.memory_bytes, c.moved_bytes) for w, k in GRID for v in VARIANTS for c in [estimate_cost(make_dense(w, k).spec, n, v)]]
    return s.createDataFrame(rows, "width int, depth int, variant string, seconds double, memory_bytes double, moved_bytes double")


def _keyed_rows(s: SparkSession, d: str) -> int:
    return load(s, d, "lineitem").agg(F.count("l_orderkey")).first()[0]


@query("variant_choice", f"WITH {O.costs_ctes('SELECT count(l_orderkey) FROM lineitem', ('native', 'runtime', 'expr'))} SELECT w::INT AS width, d::INT AS depth, arg_min(variant, seconds) AS variant FROM costs WHERE variant <> 'expr' OR 4 + 4 * w + (d - 1) * w * w + w <= 2000 GROUP BY ALL")
def variant_choice(s: SparkSession, d: str) -> DataFrame:
    n = _keyed_rows(s, d)
    return s.createDataFrame([(w, k, choose_variant(make_dense(w, k).spec, n)) for w, k in GRID], "width int, depth int, variant string")


@query("qualitative_matrix", O.grades("SELECT count(l_orderkey) FROM lineitem"))
def qualitative(s: SparkSession, d: str) -> DataFrame:
    return s.createDataFrame(qualitative_matrix(_keyed_rows(s, d)), "criterion string, variant string, grade string")
