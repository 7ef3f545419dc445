"""Queries about models take what they say from a given table: a smaller table says something else."""

import pytest

from relinfer.metrics import joined_rows
from relinfer.queries import QUERIES

READ = ("edge_counts", "edges_compact", "edges_lstm", "edges_wide", "layer_bounds", "model_checks", "model_table_sizes", "node_range_join", "params_grid", "qualitative_matrix", "variant_choice")


@pytest.mark.parametrize("name", READ)
def test_query_reads_a_table(spark, tmp_path, name):
    with pytest.raises(Exception, match=r"(?i)path"):
        QUERIES[name](spark, str(tmp_path)).collect()


def test_states_of_layers_are_not_shuffled(spark, sf):
    """dense_w8_d2: facts are dealt by id before they become rows x nodes; the plan has no exchange by id and node."""
    plan = QUERIES["dense_w8_d2"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange hashpartitioning(rid" in plan
    assert not [x for x in plan.splitlines() if "Exchange hashpartitioning(rid" in x and "node" in x.split("ENSURE")[0]]


def test_states_of_an_lstm_are_not_shuffled_or_sorted(spark, sf):
    """lstm_w32: facts are dealt by id once, and steps group by hash tables."""
    plan = QUERIES["lstm_w32"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    dealt = [x.split("[plan_id")[0] for x in plan.splitlines() if "Exchange hashpartitioning(event_id" in x]
    assert dealt and all("REPARTITION_BY_NUM" in x for x in dealt)
    assert "HashAggregate" in plan and "SortAggregate" not in plan


@pytest.mark.parametrize("name", ["dense_w32_d4", "dense_w32_d8"])
def test_layers_join_blocks_of_edges(spark, sf, name):
    """A state row joins one row with its edges to 32 targets, not 32 rows: facts that become states of 4 + 32 * depth nodes make as many joined rows,
    whatever the width of the layer after."""
    df = QUERIES[name](spark, sf)
    assert len(df.collect()) == 6000
    nodes, depth = 32, int(name[-1])
    # with the rows of the id's own join, of the biases, and of the model's and the row numbers' small tables
    assert joined_rows(df) < 6000 * (4 + nodes * depth + depth + 10)
