"""Registered queries against their SQL on the smallest tables; streams against the batch."""

import pytest

duckdb = pytest.importorskip("duckdb")

SOME = [
    "rqj_emb4", "rqj_doc16_sample10", "rqj_evt3", "rqj_cust_supp", "rqj_boxes_orders", "rqj_policy_custom", "rqj_sql_udtf", "rqj_late_vectors",
    "lfj_files_doc16", "zcj_emb4", "ghj_line4", "band_events", "codes_mincover_u10", "fragments_emb4_k2_msl2", "level_hist_u10", "replication_rates",
    "dc_observed_emb4_k2_msl2", "dedup_none_multiplicity", "exactly_once_check", "cells_nested", "filter_stats_emb4", "p_hit_curve", "hits_binomial",
    "tail_exact", "tail_poisson", "level_probs_plain", "io_improvement_curve", "fractal_d2_doc16", "knn_within_eps", "duplicate_groups",
    "op_join_asof", "op_agg_stats", "op_window_rank", "op_fn_array", "op_udf_sql", "st_static_join", "st_stream_join", "st_tumbling", "st_session",
]


@pytest.fixture(scope="module")
def duck(small):
    from spacejoin.plans.relational import TABLES

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return con


def _plain(rows):
    return sorted((tuple(float(f"{x:.9g}") if isinstance(x, float) else x for x in r) for r in rows), key=repr)


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, small, duck, name):
    import __spark_entry__ as entry

    df = entry.queries()[name](spark, small)
    columns = sorted(df.columns)
    got = [tuple(r) for r in df.select(*[f"`{c}`" for c in columns]).collect()]
    cursor = duck.execute(entry.oracle_sql()[name])
    names = [d[0] for d in cursor.description]
    want = [tuple(r[names.index(c)] for c in columns) for r in cursor.fetchall()]
    assert _plain(got) == _plain(want)


@pytest.mark.parametrize("name", ["rqj_line4", "zcj_doc16", "codes_mincover_line4", "fragments_line4_k2_msl0", "bounds_all", "rejects_dirty"])
def test_whole_table_query_equals_sql(spark, small, duck, name):
    test_query_equals_sql(spark, small, duck, name)


def test_queries_read_whole_tables(spark, small, duck):
    import __spark_entry__ as entry

    lines = duck.execute("SELECT count(*) FROM lineitem").fetchone()[0]
    assert entry.queries()["codes_mincover_line4"](spark, small).count() == lines
    for name in ("rqj_line4", "ghj_line4", "zcj_doc16", "fragments_line4_k2_msl0", "bounds_all"):
        assert "% 10" not in entry.oracle_sql()[name]


def test_entry_and_names(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).columns == ["r_id", "s_id", "dist"]
    assert set(entry.oracle_sql()) <= set(entry.queries())


ON_TABLES = [
    "dc_model_grid", "eps_for_volume_curve", "expected_levels_replicated_msl0", "expected_levels_replicated_msl2", "hits_binomial", "io_improvement_curve",
    "io_levelfile_curve", "io_rqj_curve", "io_simulator", "level_probs_plain", "level_probs_policy", "max_sortable_curve",
]


@pytest.mark.parametrize("name", ON_TABLES)
def test_model_is_asked_for_given_tables(spark, small, duck, name, monkeypatch):
    """Failed before: these made their rows up, and no table was read."""
    from spacejoin.sources import features, io

    read = []
    load, vectors = io.load, features.View.vectors
    monkeypatch.setattr(io, "load", lambda s, d, t: read.append(t) or load(s, d, t))
    monkeypatch.setattr(features.View, "vectors", lambda self, s, d: read.append(self.table) or vectors(self, s, d))
    test_query_equals_sql(spark, small, duck, name)
    assert read


@pytest.mark.parametrize("name", ["runtime_by_k_emb4", "runtime_by_k_line4_sample10", "dedup_ratio_doc16"])
def test_counts_without_all_nested_pairs(spark, small, duck, name, monkeypatch):
    """Failed before: every nested pair of fragments was built to be counted."""
    from spacejoin.plans import api, measures

    met = api.candidates

    def near_only(p, overlap=True):
        assert overlap
        return met(p, overlap)

    monkeypatch.setattr(api, "candidates", near_only)
    monkeypatch.setattr(measures, "candidates", near_only)
    test_query_equals_sql(spark, small, duck, name)


BY_BLOCKS = ["rqj_policy_k1", "exactly_once_check", "rqj_hybrid", "rqj_policy_both", "rqj_policy_msl0", "rqj_binary_partition", "zcj_emb4_levels2", "rqj_doc16_l1", "rqj_doc16_lp3", "pairs_by_lang_cube", "rqj_doc16_l2", "lfj_files_doc16", "duplicate_groups"]


@pytest.mark.parametrize("name", BY_BLOCKS)
def test_query_by_blocks_equals_sql(spark, small, duck, name, monkeypatch):
    """Failed before: hot cells were broadcast or salted; here every level is hot, and all pairs must come by blocks."""
    from spacejoin.operators import blocks, prefix

    met = []

    def counted(*args):
        met.append(args)
        return blocks.block_join(*args)

    monkeypatch.setattr(prefix, "hot_levels", lambda build, counts, *_: list(counts))
    monkeypatch.setattr(prefix, "block_join", counted)
    test_query_equals_sql(spark, small, duck, name)
    assert met
