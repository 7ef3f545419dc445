import time

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F
from test_model import by_hand

from relinfer.functions import features as X
from relinfer.metrics import agreement, joined_rows, measure, slope, sweep
from relinfer.operators import joins
from relinfer.operators.api import assert_same, infer, infer_join
from relinfer.operators.native import Conversion
from relinfer.operators.relational import Relation, relational_infer, trace
from relinfer.operators.runtime import runtime_infer
from relinfer.operators.sqlext import sql_infer
from relinfer.plans.cost import RATES, calibrate, choose_variant, relational_rows
from relinfer.plans.models import from_layer_weights, make_dense, make_lstm
from relinfer.plans.sqlgen import generate_sql
from relinfer.sources.catalog import ModelCatalog
from relinfer.sources.edges import of_model, to_edges
from relinfer.sources.facts import load, replicate, sin_series, with_row_id, write_bucketed
from relinfer.streaming.scoring import drain, late_rows, stream_infer, stream_rate, stream_relational, windowed

COLS = ["x0", "x1", "x2", "x3"]


@pytest.fixture(scope="module")
def facts(spark):
    rng = np.random.default_rng(3)
    rows = [(k, *(float(v) for v in rng.integers(-64, 64, 4) / 32), f"p{k}") for k in range(300)]
    return spark.createDataFrame(rows, "id long, x0 double, x1 double, x2 double, x3 double, payload string").cache()


def values(df):
    return {r["id"]: r["prediction"] for r in df.collect()}


VARIANTS = [
    ("relational", {}), ("relational", {"id_form": "pair", "model_filter": "layer"}), ("relational", {"bias": "separate"}), ("relational", {"projection": "early"}), ("relational", {"transpose": "stack"}), ("relational", {"aggregation": "ordered"}),
    ("native", {"dtype": "float64"}), ("native", {"dtype": "float64", "batch_size": 1}), ("native", {"dtype": "float64", "batch_size": 7}), ("native", {"dtype": "float64", "share": "node"}), ("runtime", {}),
    ("udf", {"mode": "row"}), ("udf", {"mode": "vector"}), ("udf", {"mode": "iterator"}), ("client", {}), ("client", {"engine": "runtime"}), ("client", {"transport": "rows", "chunk_rows": 100}), ("expr", {}), ("expr", {"style": "hof"}),
]


@pytest.mark.parametrize("variant,options", VARIANTS)
def test_variants_agree_on_dense(facts, variant, options):
    m = make_dense(6, 2)
    rows = facts.collect()
    want = dict(zip([r["id"] for r in rows], by_hand(m, [[r[c] for c in COLS] for r in rows])[:, 0]))
    out = infer(facts, m, COLS, variant=variant, ids=["id"], **options)
    assert out.columns == [*facts.columns, "prediction"]
    got = values(out)
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-5 for k in want)


@pytest.mark.parametrize("variant,options", [v for v in VARIANTS if v[0] != "expr" and not set(v[1]) & {"projection", "transpose", "bias"}])
def test_variants_agree_on_lstm(facts, variant, options):
    m = make_lstm(3, steps=4)
    rows = facts.collect()
    want = dict(zip([r["id"] for r in rows], by_hand(m, [[r[c] for c in COLS] for r in rows])[:, 0]))
    if options.get("id_form"):
        options = {"model_filter": "none"}
    got = values(infer(facts, m, COLS, variant=variant, ids=["id"], **options))
    assert all(abs(got[k] - want[k]) < 1e-5 for k in want)


@pytest.mark.parametrize("variant,options", VARIANTS)
def test_nulls_and_empty(spark, variant, options):
    df = spark.createDataFrame([(1, 1.0, None, 1.0, 1.0, "a"), (2, 1.0, 1.0, 1.0, 1.0, None)], "id long, x0 double, x1 double, x2 double, x3 double, payload string")
    got = values(infer(df, make_dense(3, 1), COLS, variant=variant, ids=["id"], **options))
    assert got[1] is None
    assert got[2] is not None and not np.isnan(got[2])
    assert infer(df.where("id < 0"), make_dense(3, 1), COLS, variant=variant, ids=["id"], **options).count() == 0


def test_null_policies(spark):
    df = spark.createDataFrame([(1, None), (2, 2.0)], "id long, x0 double")
    m = from_layer_weights([np.array([[2.0]]), np.array([1.0])], ["linear"])
    assert values(infer(df, m, ["x0"], variant="expr", on_null="fill")) == {1: 1.0, 2: 5.0}
    with pytest.raises(Exception, match="null input"):
        infer(df, m, ["x0"], variant="expr", on_null="error").collect()


def test_clashing_output_names(facts):
    with pytest.raises(ValueError):
        infer(facts, make_dense(2, 1), COLS, variant="native", outputs=["payload"])


def test_several_outputs(spark, facts):
    m = make_dense(5, 1, n_outputs=3)
    a = infer(facts, m, COLS, variant="native", dtype="float64")
    b = infer(facts, m, COLS, variant="relational", ids=["id"], how="joins")
    c = infer(facts, m, COLS, variant="relational", ids=["id"], how="pivot")
    for x in (b, c):
        assert x.columns == a.columns and x.select(a.columns).exceptAll(a).count() == 0
    wide = facts.select("id", F.array(*COLS).alias("v"))
    assert infer(wide, m, ["v"], variant="native", dtype="float64").drop("v").exceptAll(a.drop(*COLS, "payload")).count() == 0


def test_plans(spark, facts):
    m = make_dense(6, 2)
    flat = spark.createDataFrame(facts.collect(), facts.schema)
    # one exchange of the inputs and none between layers; late projection deals the payload out once more for its join
    for projection, most in (("early", 1), ("late", 2)):
        out = relational_infer(flat, m, COLS, ["id"], partitions=4, projection=projection)
        out.collect()
        text = out._jdf.queryExecution().executedPlan().toString()
        final = text[: text.index("== Initial Plan ==")] if "== Initial Plan ==" in text else text
        assert final.count("Exchange hashpartitioning") == most
    for variant in ("native", "runtime", "expr"):
        plan = infer(flat, m, COLS, variant=variant)._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan
    ordered = relational_infer(flat, m, COLS, ["id"], partitions=4, aggregation="ordered")
    plan = ordered._jdf.queryExecution().executedPlan().toString()
    assert "SortAggregate" in plan


@pytest.mark.parametrize("options", [{}, {"id_form": "pair", "model_filter": "layer"}, {"bias": "separate"}, {"projection": "early"}, {"form": "iterative"}])
def test_blocks_of_edges(spark, facts, options):
    """Layers narrower and wider than a block, several outputs, null inputs: as edge by edge, in fewer joined rows."""
    rows = [tuple(r) for r in facts.limit(40).collect()] + [(1000, None, 1.0, 0.5, 0.25, "n"), (1001, None, None, None, None, None)]
    df = spark.createDataFrame(rows, facts.schema)
    for m in (make_dense(3, 1), make_dense(70, 2), make_dense(33, 1, activation="sigmoid", n_outputs=1 if options.get("projection") else 40)):
        got, want = (infer(df, m, COLS, variant="relational", ids=["id"], aggregation=a, **options) for a in ("blocks", "hash"))
        assert got.columns == want.columns
        got, want = ({r["id"]: tuple(r)[6:] for r in x.collect()} for x in (got, want))
        assert got.keys() == want.keys() and len(got) == 42 and got[1000] == (None,) * m.spec.n_outputs
        assert all((x is None) == (y is None) and (x is None or abs(x - y) < 1e-9) for k in want for x, y in zip(got[k], want[k], strict=True))


def test_blocks_of_a_table_of_edges(spark, facts):
    """Edges left out weigh nothing, edges given twice count twice."""
    m = make_dense(6, 2)
    for edges in (to_edges(spark, m, sparse=True), to_edges(spark, m).union(to_edges(spark, m).where("node_in = 5"))):
        rel = Relation(m.spec, edges)
        got, want = (values(relational_infer(facts, rel, COLS, ["id"], aggregation=a)) for a in ("blocks", "hash"))
        assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in want)


def test_row_counts_match_the_formula(spark, facts):
    m, n = make_dense(6, 2), facts.count()
    state = trace(Relation.of(spark, m), facts, ["id"], COLS, transpose="explode")
    state.collect()
    assert joined_rows(state) == relational_rows(m.spec, n)["joined_rows"]


def test_bucketed_facts_need_no_exchange(spark, facts):
    t = write_bucketed(facts, "facts_bucketed", 4, ["id"])
    out = relational_infer(t, make_dense(3, 1), COLS, ["id"])
    assert "Exchange hashpartitioning" not in out._jdf.queryExecution().executedPlan().toString()
    assert out.count() == facts.count()
    spark.sql("DROP TABLE facts_bucketed")


def test_filter_and_payload_reach_the_scan(spark, sf):
    o = load(spark, sf, "orders")
    m = from_layer_weights([np.array([[1.0]]), np.array([0.0])], ["linear"])
    out = infer(o, m, ["o_totalprice"], variant="native", where="o_custkey > 10", payload=["o_orderkey"])
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThan(o_custkey,10)" in plan and "o_orderpriority" not in plan


@pytest.mark.parametrize("form", ["nested", "cte"])
@pytest.mark.parametrize("model", [make_dense(4, 2), make_lstm(3, 4), make_dense(3, 1, n_outputs=2, activation="tanh")])
def test_one_text_in_two_engines(spark, facts, form, model):
    con = duckdb.connect()
    p, e = facts.toPandas(), of_model(spark, model).edges.toPandas()  # noqa: F841
    con.execute("CREATE TABLE facts AS SELECT * FROM p")
    con.execute("CREATE TABLE net AS SELECT * FROM e")
    facts.createOrReplaceTempView("facts")
    of_model(spark, model).edges.createOrReplaceTempView("net")
    args = (model.spec, "facts", "net", COLS, ["id"])
    a = spark.sql(generate_sql(*args, form=form)).toPandas().sort_values("id")
    b = con.execute(generate_sql(*args, dialect="duckdb", form=form)).df().sort_values("id")
    outs = [c for c in a.columns if c.startswith("prediction")]
    assert np.allclose(a[outs], b[outs]) and len(a) == len(b) == 300


def test_recursive_text_is_refused():
    with pytest.raises(ValueError, match="recursive"):
        generate_sql(make_dense(2, 1).spec, "f", "m", COLS, ["id"], form="recursive")


def test_sql_clause(spark, facts):
    facts.createOrReplaceTempView("facts")
    models = {"net": make_dense(3, 1)}
    out = sql_infer(spark, "SELECT f.payload, f.prediction FROM facts AS f INFERENCE JOIN net ON (x0, x1, x2, x3) WHERE f.id < 5 -- 'INFERENCE JOIN'", models, variant="native")
    assert out.count() == 5
    with pytest.raises(ValueError):
        sql_infer(spark, "SELECT * FROM facts INFERENCE JOIN other ON (x0)", models)


def test_composition(facts):
    out = facts.where("id < 50").transform(infer_join(make_dense(3, 1), COLS, variant="expr")).groupBy().agg(F.count("prediction"))
    assert out.first()[0] == 50
    dup = facts.select("id", *[F.lit(1.0).alias(c) for c in COLS])
    scored = infer(dup, make_dense(3, 1), COLS, variant="native", dedup_inputs=True)
    assert scored.count() == 300 and scored.select("prediction").distinct().count() == 1


def test_assert_same_finds_differences(facts):
    a = infer(facts, make_dense(3, 1), COLS, variant="expr")
    b = a.withColumn("prediction", F.when(F.col("id") == 7, 9.0).otherwise(F.col("prediction")))
    assert assert_same(a, a).count() == 0 and assert_same(a, b).count() == 2
    assert agreement(a, b, ["id"]).first()["beyond"] == 1


def test_foreign_adapter(facts):
    class Mean:
        def load(self, data):
            return len(data)

        def run(self, session, x):
            return x.mean(axis=1, keepdims=True) + session

    got = values(runtime_infer(facts, b"12", COLS, adapter=Mean()))
    row = facts.where("id = 3").first()
    assert got[3] == pytest.approx(np.mean([row[c] for c in COLS]) + 2, abs=1e-6)


def test_series(spark):
    s = sin_series(spark, 20, 0.5).withColumn("k", F.lit(1))
    a = X.series_by_window(s, ["k"], ["seq"], "value", 3).select("seq", "value_0", "value_1", "value_2")
    b = X.series_by_join(s, ["k"], "seq", "value", 3).select("seq", "value_0", "value_1", "value_2")
    assert a.count() == 18 and a.exceptAll(b).count() == 0
    assert X.series_by_window(s, ["k"], ["seq"], "value", 3, incomplete="null").count() == 20


def test_row_ids_and_replicas(spark, facts):
    a = with_row_id(facts, order=["payload"]).select("rid", "payload")
    b = with_row_id(facts, mode="window", order=["payload"]).select("rid", "payload")
    assert a.exceptAll(b).count() == 0 and a.select("rid").distinct().count() == 300
    r = replicate(facts, 3, "id")
    assert r.count() == 900 and r.select("id").distinct().count() == 900


def test_encodings(spark):
    df = spark.createDataFrame([(1.0, "a"), (3.0, "b"), (None, None)], "v double, c string")
    out = X.onehot_apply(X.minmax_apply(df, X.minmax_fit(df, ["v"]), ["v"]), "c", X.onehot_fit(df, "c")).collect()
    assert [tuple(r) for r in out] == [(0.0, "a", 1.0, 0.0), (1.0, "b", 0.0, 1.0), (None, None, 0.0, 0.0)]


def test_asof_and_scored_sets(spark):
    left = spark.createDataFrame([(1, 10, "a"), (1, 5, "b"), (2, 10, "c"), (1, 20, "d")], "k int, t int, n string")
    right = spark.createDataFrame([(1, 5, 0.5), (1, 15, 1.5), (2, 11, 2.5)], "k int, t int, v double")
    got = {r["n"]: r["v"] for r in joins.asof(left, right, ["k"], "t", ["v"]).collect()}
    assert got == {"a": 0.5, "b": 0.5, "c": None, "d": 1.5}
    assert joins.new_rows(left, right, ["k", "t"]).count() == 3 and joins.scored_rows(left, right, ["k", "t"]).count() == 1


def test_measures(facts):
    r = measure(lambda: facts.count())
    assert r.seconds > 0 and r.peak_mb > 100
    assert slope([1, 2, 4], [3, 6, 12]) == pytest.approx(1)


def test_streams(spark, facts, tmp_path):
    timed = facts.withColumn("ts", (F.lit(1_700_000_000) + F.col("id") * 60).cast("timestamp"))
    timed.where("id < 200").write.parquet(f"{tmp_path}/in")
    timed.where("id >= 200").write.mode("append").parquet(f"{tmp_path}/in")
    sdf = spark.readStream.schema(timed.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    m = make_dense(3, 1)
    for variant in ("native", "runtime", "expr", "udf"):
        got = drain(stream_infer(sdf, m, COLS, variant).select("id", "prediction"), f"out_{variant}")
        assert agreement(got, infer(facts, m, COLS, variant="expr"), ["id"]).first()["beyond"] == 0 and got.count() == 300
    with pytest.raises(ValueError):
        stream_infer(sdf, m, COLS, "relational")
    seen = []
    versions = iter([make_dense(3, 1), make_dense(4, 1)] * 20)
    q = stream_relational(sdf, lambda: next(versions), COLS, ["id"], lambda df, epoch: seen.append(df.count())).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sum(seen) == 300 and len(seen) > 1
    win = drain(windowed(stream_infer(sdf, m, COLS, "expr"), "1 hour", watermark="10 days", dedup="id").select("n"), "wins", "complete")
    assert win.agg(F.sum("n")).first()[0] == 300


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    def arrive(rows):
        spark.createDataFrame(rows, "m int, prediction double").select("prediction", (F.lit(1_700_000_000) + F.col("m") * 60).cast("timestamp").alias("ts")).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")

    def run():
        sdf = spark.readStream.schema("prediction double, ts timestamp").parquet(f"{tmp_path}/in")
        out = windowed(sdf, "10 minutes", watermark="1 minute").writeStream.format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/at")
        q = out.trigger(availableNow=True).start()
        q.awaitTermination()
        return q

    arrive([(m, 1.0) for m in range(100)])
    assert late_rows(run()) == 0
    arrive([(0, 5.0), (200, 1.0)])
    assert late_rows(run()) == 1
    assert 0 < spark.read.parquet(f"{tmp_path}/out").agg(F.sum("total")).first()[0] <= 100


def test_rate_source(spark):
    sdf = stream_rate(spark, 200, 2).select("ts", "value", *[(F.col("value") % 7 / 8).alias(c) for c in COLS])
    q = stream_infer(sdf, make_dense(3, 1), COLS, "expr").writeStream.format("memory").queryName("rated").start()
    for _ in range(100):
        if spark.table("rated").count():
            break
        time.sleep(0.2)
    q.stop()
    got = spark.table("rated")
    assert got.count() > 0 and got.where("prediction IS NULL").count() == 0


@pytest.mark.parametrize("variant", ["native", "runtime"])
def test_conversion_is_accounted(spark, facts, variant):
    m, seen = make_dense(6, 2), Conversion(spark)
    infer(facts, m, COLS, variant=variant, conversion=seen).collect()
    assert seen.bytes.value == 4 * facts.count() * (len(COLS) + 1)
    assert seen.seconds.value > 0 and seen.scoring.value > 0


def test_sweep_feeds_the_cost_model(spark, facts):
    runs = sweep(facts, "id", COLS, [make_dense(3, 1), make_dense(64, 2)], [100, 300], ["native", "client", "expr", "relational"], joined=20_000)
    assert [(n, v) for s, n, v, _ in runs if s.layers[0].units == 3] == [(n, v) for n in (100, 300) for v in ("native", "client", "expr", "relational")]
    assert [v for s, n, v, _ in runs if s.layers[0].units == 64] == ["native", "client"] * 2  # too many edges, too many joined rows
    rates = calibrate(runs)
    assert all(x >= 0 for r in rates.values() for x in r) and rates["runtime"] == RATES["runtime"]
    assert choose_variant(make_dense(3, 1).spec, 10**6, rates=rates) in ("expr", "runtime", "native")


def test_edge_case_sql_filter_of_model(spark):
    e = of_model(spark, make_dense(4, 2)).slice(2)
    assert e.count() == 16


@pytest.mark.parametrize("variant", ["native", "relational", "expr", "runtime"])
def test_models_by_name(spark, facts, tmp_path, variant):
    c = ModelCatalog(spark, str(tmp_path))
    c.register("net", make_dense(3, 1))
    c.register("net", make_dense(6, 2))
    score = lambda model, **o: values(infer(facts, model, COLS, variant=variant, ids=["id"], **o))
    assert score("net", catalog=c) == pytest.approx(score(make_dense(6, 2)), abs=1e-6)
    assert score("net", catalog=c, version=1) == pytest.approx(score(make_dense(3, 1)), abs=1e-6)
    with pytest.raises(ValueError, match="catalog"):
        score("net")
    with pytest.raises(KeyError):
        score("other", catalog=c)


def test_workers_tell_models_apart(facts):
    """Models that follow each other in one worker are known by their weights, not by an address on the driver."""
    got = []
    for k in range(6):
        m = from_layer_weights([np.full((4, 1), float(k)), np.array([0.5])], ["linear"])
        out = values(infer(facts, m, COLS, variant="native", dtype="float64"))
        sums = {r["id"]: sum(r[c] for c in COLS) for r in facts.collect()}
        got.append(all(abs(out[i] - (k * v + 0.5)) < 1e-9 for i, v in sums.items()))
    assert all(got)


def test_client_holds_one_piece_at_a_time(spark, monkeypatch):
    """Neither scoring by rows nor aggregation at the client takes all rows at once; pieces add up to the whole."""
    from pyspark.sql.classic.dataframe import DataFrame

    from relinfer.operators import client

    monkeypatch.setattr(client, "HELD", 64)
    monkeypatch.setattr(DataFrame, "collect", lambda self: pytest.fail("all rows at once"))
    monkeypatch.setattr(DataFrame, "toPandas", lambda self: pytest.fail("all rows at once"))
    df = spark.range(1000).selectExpr("id", "id % 3 AS g", "id / 512D AS x0", "IF(id = 7, NULL, 0.5D) AS x1")
    got = client.client_infer(df, make_dense(4, 1, n_inputs=2), ["x0", "x1"], transport="rows", dtype="float64")
    means = client.client_pipeline(df, make_dense(4, 1, n_inputs=2), ["x0", "x1"], ["g"], dtype="float64")
    monkeypatch.undo()
    want = client.client_infer(df, make_dense(4, 1, n_inputs=2), ["x0", "x1"], dtype="float64")
    assert sorted(map(tuple, got.collect()), key=lambda r: r[0]) == sorted(map(tuple, want.collect()), key=lambda r: r[0])
    grouped = {r.g: (r.m, r.n) for r in want.groupBy("g").agg({"prediction": "avg", "*": "count"}).select("g", F.col("avg(prediction)").alias("m"), F.col("count(1)").alias("n")).collect()}
    assert {r.g: r.n for r in means.itertuples()} == {g: n for g, (_, n) in grouped.items()}
    assert all(abs(r.mean_prediction - grouped[r.g][0]) < 1e-12 for r in means.itertuples())
