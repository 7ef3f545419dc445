import numpy as np
import pytest

from relinfer.operators import kernels
from relinfer.operators.client import predictor
from relinfer.operators.native import Device, PackedModel, device, pack, parallel_pack
from relinfer.plans.cost import calibrate, choose_variant, estimate_cost, flops, qualitative_matrix, relational_rows
from relinfer.plans.models import Model, from_layer_weights, make_dense, make_lstm, perceptron, xor
from relinfer.plans.spec import LSTM, Dense, ModelSpec, edge_count, param_count
from relinfer.sources.catalog import ModelCatalog
from relinfer.sources.edges import ModelTable, check_edges, create_sql, edge_arrays, insert_sql, of_model, to_edges


def sigmoid(x):
    return 1 / (1 + np.exp(-x))


def by_hand(model, x, literal=False):
    """Row by row, in double precision. literal: an output gate without its sigmoid."""
    out = []
    for row in np.asarray(x, float):
        a = row
        for layer, arrays in zip(model.spec.layers, model.arrays):
            arrays = [np.asarray(v, float) for v in arrays]
            if isinstance(layer, LSTM):
                k, r, b = arrays
                n = layer.units
                h, c = np.zeros(n), np.zeros(n)
                for v in row:
                    i, f, g, o = np.split(v * k[0] + b + h @ r, 4)
                    c = sigmoid(f) * c + sigmoid(i) * np.tanh(g)
                    h = (o if literal else sigmoid(o)) * np.tanh(c)
                a = h
            else:
                z = a @ arrays[0] + arrays[1]
                a = {"linear": lambda z: z, "relu": lambda z: np.maximum(z, 0), "sigmoid": sigmoid, "tanh": np.tanh}[layer.activation](z)
        out.append(a)
    return np.array(out)


def test_counts():
    assert param_count(make_dense(512, 8).spec) == 1_837_568
    assert param_count(make_dense(128, 8).spec) == 115_328
    assert [param_count(make_dense(32, d).spec) for d in (2, 4, 8)] == [1_184, 3_232, 7_328]
    assert edge_count(make_dense(8, 2).spec) == 108
    assert edge_count(make_lstm(128).spec) == 16_641
    assert param_count(make_dense(8, 2).spec, True) == 104 + 17


def test_hand_computed_net():
    m = from_layer_weights([np.array([[1.0, -1.0], [0.5, 2.0]]), np.array([0.25, -0.5]), np.array([[2.0], [1.0]]), np.array([1.0])], ["relu", "linear"])
    # (1, 2): relu(1 + 1 + .25), relu(-1 + 4 - .5) -> 2 * 2.25 + 2.5 + 1
    assert pack(m).predict(np.array([[1, 2]], np.float32))[0, 0] == 8.0


def test_xor_and_perceptron():
    x = np.array([[0, 0], [0, 1], [1, 0], [1, 1]], np.float32)
    assert pack(xor()).predict(x)[:, 0].tolist() == [0, 1, 1, 0]
    assert (pack(perceptron([1, 1], -1.5)).predict(x)[:, 0] > 0.5).tolist() == [False, False, False, True]


@pytest.mark.parametrize("act", ["linear", "relu", "sigmoid", "tanh"])
def test_activations_at_extremes(act):
    x = np.array([[0.0, 1e6, -1e6, np.nan]])
    kernels.ACT[act](x)
    want = {"linear": [0, 1e6, -1e6], "relu": [0, 1e6, 0], "sigmoid": [0.5, 1, 0], "tanh": [0, 1, -1]}[act]
    assert np.allclose(x[0, :3], want) and np.isnan(x[0, 3])


@pytest.mark.parametrize("steps", [1, 2, 3, 5])
@pytest.mark.parametrize("fuse", [True, False])
def test_lstm_steps(steps, fuse):
    m = make_lstm(6, steps)
    x = np.sin(np.arange(7 * steps).reshape(7, steps))
    got = PackedModel(m.spec, list(m.arrays), "float64", fuse_gates=fuse).finish().predict(x)
    assert np.allclose(got, by_hand(m, x), atol=1e-12)


def test_output_gate_matters():
    m = make_lstm(4)
    x = np.sin(np.arange(30).reshape(10, 3))
    assert np.abs(by_hand(m, x) - by_hand(m, x, literal=True)).max() > 1e-3


@pytest.mark.parametrize("bias_mode", ["matrix", "vector"])
@pytest.mark.parametrize("layout", ["transposed", "plain"])
def test_layouts_agree(bias_mode, layout):
    m = make_dense(16, 3)
    x = np.random.default_rng(0).random((50, 4))
    got = PackedModel(m.spec, list(m.arrays), "float64", 64, bias_mode, layout).finish().predict(x)
    assert np.allclose(got, by_hand(m, x))


@pytest.mark.parametrize("model", [make_dense(8, 2), make_lstm(5), make_dense(3, 1, n_inputs=6, n_outputs=4, activation="tanh")])
def test_runtime_graph(model):
    x = np.random.default_rng(1).random((20, model.spec.n_inputs)).astype(np.float32)
    assert np.allclose(predictor(model, "runtime")(x), by_hand(model, x), rtol=1e-5, atol=1e-6)


def test_edges_round_trip(spark):
    for m in (make_dense(5, 2), make_lstm(4)):
        for packed in (parallel_pack(to_edges(spark, m).repartition(3), m.spec), of_model(spark, m).as_object()):
            for a, b in zip(m.arrays, packed.arrays):
                assert all(np.array_equal(x, y) for x, y in zip(a, b))
        t = ModelTable.from_tuple(of_model(spark, m).as_tuple())
        assert t.spec == m.spec and t.edges.count() == edge_count(m.spec)


def test_edge_checks(spark):
    m = make_dense(4, 1)
    e = to_edges(spark, m)
    assert check_edges(e, m.spec) == []
    assert check_edges(e.where("node <> 5"), m.spec)
    assert check_edges(e.unionAll(e.limit(1)), m.spec)
    with pytest.raises(ValueError):
        parallel_pack(e.where("not (node_in = 0 and node = 5)"), m.spec)
    assert len(to_edges(spark, m, ids="pair").columns) == 16 and len(e.columns) == 14
    sparse = to_edges(spark, m, sparse=True)
    assert sparse.count() < e.count() and sparse.select("node").distinct().count() == e.select("node").distinct().count()


def test_lstm_kernel_is_stored_once():
    assert len(edge_arrays(make_lstm(4, 2))["node"]) == len(edge_arrays(make_lstm(4, 6))["node"])


def test_insert_text(spark):
    import duckdb

    m = make_dense(3, 1)
    con = duckdb.connect()
    con.execute(create_sql("net"))
    for statement in insert_sql(m, "net", "duckdb", rows=7):
        con.execute(statement)
    assert con.execute("SELECT count(*), sum(w_i) FROM net").fetchone() == (edge_count(m.spec), float(edge_arrays(m)["w_i"].sum()))


def test_catalog(spark, tmp_path):
    c = ModelCatalog(spark, str(tmp_path))
    assert c.register("net", make_dense(4, 1)) == 1 and c.register("net", make_dense(8, 1)) == 2
    assert c.list() == [("net", 1), ("net", 2)] and c.get("net").spec == make_dense(8, 1).spec and c.get("net", 1).spec == make_dense(4, 1).spec
    assert c.validate("net") == [] and c.describe("net").count() == 2
    assert "PushedFilters: [IsNotNull(node), GreaterThanOrEqual" in c.get("net").slice(1)._jdf.queryExecution().toString()
    c.drop("net", 1)
    assert c.versions("net") == [2]
    with pytest.raises(KeyError):
        c.get("other")


def test_spec_errors():
    for spec in (ModelSpec(0, (Dense(1),)), ModelSpec(2, (Dense(2), LSTM(3, 2))), ModelSpec(2, (LSTM(3, 3),)), ModelSpec(2, (Dense(1, "swish"),)), ModelSpec(2, ())):
        with pytest.raises(ValueError):
            spec.validate()
    m = make_lstm(3)
    assert ModelSpec.from_json(m.spec.to_json()) == m.spec
    with pytest.raises(ValueError):
        Model(make_dense(4, 1).spec, make_dense(5, 1).arrays).validate()
    with pytest.raises(RuntimeError):
        device("gpu")


def test_device_transfers():
    m = make_dense(4, 2)
    bulk, fine = Device("mock"), Device("mock")
    PackedModel(m.spec, list(m.arrays), bias_mode="vector").finish(bulk)
    PackedModel(m.spec, list(m.arrays), bias_mode="vector").finish(fine, "fine")
    cells = sum(a.size for layer in m.arrays for a in layer)
    assert bulk.transfers == 6 and fine.transfers == cells and bulk.bytes == fine.bytes


def test_costs():
    for v in ("relational", "native", "runtime", "udf", "client"):
        a, b, c = (estimate_cost(make_dense(w, 4).spec, n, v) for w, n in ((32, 1000), (32, 2000), (64, 1000)))
        assert b.work == 2 * a.work and c.work > a.work
    spec = make_dense(8, 2).spec
    assert relational_rows(spec, 10) == {"input_rows": 40, "joined_rows": 1040, "grouped_rows": 170}
    assert flops(make_lstm(4).spec, 1) == 8 * 3 * 4 * 5 + 8
    assert choose_variant(spec, 10**9) == "expr" and choose_variant(make_dense(512, 8).spec, 10**9) == "runtime"
    assert choose_variant(make_dense(32, 2).spec, 10**5, portable=True) == "relational" and choose_variant(make_lstm(64).spec, 10**9, runtime_available=False) == "native"
    with pytest.raises(ValueError):
        choose_variant(make_dense(512, 8).spec, 10**9, python_workers=False)
    grades = {(c, v): g for c, v, g in qualitative_matrix()}
    assert grades["performance, large models", "relational"] == "bad" and grades["performance, large models", "native"] == "good"
    rates = calibrate([(make_dense(w, 2).spec, 1000, "native", 1 + 1e-9 * flops(make_dense(w, 2).spec, 1000)) for w in (8, 16, 32, 64)])
    assert rates["native"][0] == pytest.approx(1e-9, rel=1e-3) and rates["native"][1] == pytest.approx(1, rel=1e-3)
