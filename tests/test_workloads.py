import pytest
from conftest import same

from grovespan.workloads import registry

QUERIES, SQL = registry.queries(), registry.oracle_sql()
#: A look at each group; the driver runs all of them at a larger scale.
SOME = [
    "encode_customer_tree", "encode_conv_tree", "encode_visits", "encode_doc_lines", "guide_order_tree", "zone_map", "ancestor_pairs", "twig_full_output", "wildcard_step", "child_axis_or",
    "gate_thresholds", "block_truth_table", "dnf_disjunct_counts", "candidate_docs_and", "matches_rollup_region", "session_visits_match", "shared_phrases", "qs1_s1", "qs2_vary", "qs3_s5",
]


@pytest.mark.parametrize("name", SOME)
def test_query_equals_its_sql(spark, sf, name):
    same(QUERIES[name](spark, sf), SQL[name])


@pytest.mark.parametrize("name", ["validate_elements", "validate_customer_elements"])
def test_validated_trees_are_those_of_the_sql(spark, sf, name):
    same(QUERIES[name](spark, sf), SQL[name])


def test_every_sql_belongs_to_a_query():
    assert set(SQL) <= set(QUERIES)


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 2645
    assert set(e.oracle_sql()) <= set(e.queries())


@pytest.mark.parametrize("name", ["experiment_twigs", "table1_cardinality", "experiment_ratios", "metrics_or_growth", "metrics_split_vs_holistic"])
def test_cursor_experiments_keep_no_tree(spark, sf, name):
    """They read the tags of their queries in one pass, and the tree is not written to memory or disk."""
    plan = QUERIES[name](spark, sf)._jdf.queryExecution().toString()
    assert "InMemoryRelation" not in plan and plan.split("== Physical Plan ==")[1].count("MapInArrow") == 1
