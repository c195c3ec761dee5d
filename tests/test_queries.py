"""Registered queries against their DuckDB oracles."""

from collections import Counter

import pandas as pd
import pytest

from taxotime.plans import queries as Q

#: One query for each kind of oracle; the driver compares all of them.
NAMES = [
    "encode_geo", "encode_product", "leaves_geo", "parents_geo", "lca_pairs", "root_delete", "ex_history_t4", "ex_replay", "ex_pattern_all", "depth_clamp", "ex_inheritance", "ex_plane",
    "history_events_small", "history_retro", "bitemporal_asof", "diff_geo", "sharing", "pattern_nation_all", "personalize_region", "personalize_paths", "personalize_interval", "temporal_ops",
    "nav_and", "nav_not_any", "multi_ontology", "inherit_turns", "direct_code_propagation", "consolidated_error", "depth_curve", "subtree_sum", "asof_class", "dag_reach", "dag_ancestors", "vector_filtered_topk",
    "history_forest", "diff_forest", "lookup_codes", "multi_versions", "history_retro_geo", "retro_change_geo", "query_mix", "answers_conv", "not_any_turns", "request_words", "dimension_index", "twig_built", "twig_holistic",
    "dag_temporal", "closed_forms", "past_dossier", "bitemporal_changes", "stream_changes", "stream_late", "stream_sessions", "moving_changes", "xml_round_trip", "benchmark_text",
]


def rows(df: pd.DataFrame, cols) -> Counter:
    def one(v):
        if pd.isna(v):
            return "None"
        return str(int(v)) if isinstance(v, float) and v == int(v) else str(v)

    return Counter(tuple(map(one, r)) for r in df[cols].astype(object).itertuples(index=False))


@pytest.mark.parametrize("name", NAMES)
def test_oracle(spark, sf, duck, name):
    got, want = Q.QUERIES[name](spark, sf).toPandas(), duck.execute(Q.ORACLES[name]).fetchdf()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got, sorted(got.columns)) == rows(want, sorted(got.columns))


def test_html(spark, sf):
    e = Q.html_elements(spark, sf).toPandas()
    for _, page in e.groupby("resource_id"):
        assert sorted(page.elem_pre) == sorted(page.elem_post) == list(range(1, len(page) + 1))
        assert (page.elem_post - page.elem_pre + page.elem_lev - 1 >= 0).all()
    twig = Q.twig_article_p(spark, sf).toPandas()
    assert len(twig) == e.path.str.match("^/html/body/article(/[^/]+)*/p$").sum() > 0
