"""Registered queries against the statements that recompute them: some of each kind, or all with FULL_CATALOG=1."""

import os

import pytest

from fragclosure import catalog
from fragclosure.functions.algebra import BOOLEAN
from fragclosure.operators.complement import complement
from fragclosure.operators.fragmentation import fragmented

from .util import duck_rows, spark_rows

SOME = (
    "closure_smart_delta closure_power_split_2 connection_selected power_3 closure_sql_bounded path_labels_bounded bom_hierarchy_rollup tree_closure_hierarchy "
    "disconnection_sets requirements_report routes_in_ring complement_cost ds_connection_5 ds_connection_interleaved ds_batch_pairs ds_min_cost_region ds_cyclic_border_scope ds_bom_hierarchy "
    "delete_connection update_stream_final insert_classify reach_rollup reach_pivot asof_updates session_updates range_fragments interval_overlaps set_ops_borders doc_components pages_bipartite knn_label_graph encoded_nodes "
    "ds_connection_by_stored similarity_min_cost reach_summary_answers insert_adjacent delete_border_arc two_hops selected_arcs join_forms semi_anti_outer border_pairs "
    "arcs_cube distinct_ends weight_quantiles order_gaps running_weights dearest_arcs bags_and_sets page_hosts event_keys simple_paths_3 routed_queries"
).split()
NAMES = sorted(catalog.ORACLES) if os.environ.get("FULL_CATALOG") else SOME


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_statement(spark, duck, sf, name):
    assert spark_rows(catalog.QUERIES[name](spark, sf)) == duck_rows(duck, catalog.ORACLES[name])


@pytest.mark.parametrize("name", sorted(set(catalog.QUERIES) - set(catalog.ORACLES)) if os.environ.get("FULL_CATALOG") else ["engine_work"])
def test_query_without_statement_runs(spark, sf, name):
    assert catalog.QUERIES[name](spark, sf).count() > 0


def test_diameters_are_those_of_all_nodes(spark, sf):
    out = {}
    for r in catalog.NET8.df(spark, sf).collect():
        out.setdefault(r.frag, {}).setdefault(r.src, set()).add(r.dst)
    want = {}
    for frag, arcs in out.items():
        for start in arcs:
            seen, front, hops = {start}, {start}, 0
            while front := {d for n in front for d in arcs.get(n, ())} - seen:
                seen, hops = seen | front, hops + 1
            want[frag] = max(want.get(frag, 0), hops)
    assert {r.frag: r.diameter for r in catalog.QUERIES["fragment_diameters"](spark, sf).collect()} == want


def test_batch_complement_covers_every_event(spark, sf):
    after = fragmented(catalog.QUERIES["update_stream_final"](spark, sf))
    assert not after.topology.is_acyclic()
    want = spark_rows(complement(after, BOOLEAN, after.scope))
    assert spark_rows(catalog.QUERIES["update_batch_complement"](spark, sf).select(*want[0])) == want


@pytest.mark.skipif(not os.environ.get("FULL_CATALOG"), reason="closes whole graphs: some minutes")
def test_fragments_and_selections_each_help(spark, sf):
    """Both together make fewer pairs than selections alone on several fragments, in rounds that follow the fragments."""
    rows = {(r.fragments, r.variant): r for r in catalog.QUERIES["ablation_rounds"](spark, sf).collect()}
    for n in (3, 5, 8, 25):
        assert rows[n, "both"].rounds <= rows[n, "both"].widest_fragment + 1
    pairs = {r.variant: r.pairs for r in catalog.QUERIES["ablation_5"](spark, sf).collect()}
    assert pairs["selections"] < pairs["neither"] and pairs["fragments"] < pairs["neither"]
