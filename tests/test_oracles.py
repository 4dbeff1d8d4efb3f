"""Registered queries against their SQL twins on the smallest tables."""

import glob
import os

import duckdb
import pytest

from histreach import harness

SF = "/root/testdata/sf0.001"
SOME = ["q1_at_copart_month", "q2_every_cosupp_week", "q4_at_least_cosupp_week", "q5_first_copart_month", "q6_longest_run_cosupp_week", "q7_all_times_copart_month", "q8_topk_longest_cosupp_week", "q9_topk_most_cosupp_week", "b5_items_at", "k3_words_every", "w15_first_directed", "s1_single_edges", "s6_node_life", "s12_words", "s14_lifespan_algebra", "s18_present", "s19_rollup_day_to_month", "p_prune_at_least", "g3_distance_mean", "g5_distance_at_least", "g7_topk_within_distance", "g8_wedge_longest", "g9_triangle_topk", "k5_component_labels", "s16_operational_edges", "w10_report_trade_day", "w10_report_copart_month", "k6_both_ends_some", "e3_hop_at_least", "p5_run_bound", "c8_recall_k_seeds_copart_month", "w13_topk_agreement_cosupp_week"]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


@pytest.mark.skipif(not os.path.exists(SF), reason="needs the given tables")
@pytest.mark.parametrize("name", SOME)
def test_same_rows(spark, duck, name):
    df = harness.QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    got = df.select(*columns).collect()
    result = duck.execute(harness.ORACLE_SQL[name])
    names = [d[0] for d in result.description]
    assert sorted(names) == columns
    want = [tuple(row[names.index(c)] for c in columns) for row in result.fetchall()]
    tidy = lambda rows: sorted(repr(tuple(round(x, 9) if isinstance(x, float) else x for x in r)) for r in rows)
    assert tidy(got) == tidy(want)


def test_contract_without_corpus_modules():
    """The entry module works when the corpus operators and their pipeline are gone."""
    import subprocess
    import sys

    code = "import sys; sys.modules['histreach.llm'] = None; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; q = e.queries(); assert 'q3_some_copart_month' in q and not any(n.startswith('op') for n in q); e.oracle_sql()"
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    subprocess.run([sys.executable, "-c", code], cwd=root, check=True, timeout=120)
