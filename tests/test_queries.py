"""Queries against their SQL on the smallest given tables."""

import os

import duckdb
import pytest

import __spark_entry__ as entry

DIR = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
FAST = ["m_long", "m_ambig", "m_extend", "d_scan", "d_search", "d_pieces", "i_grams", "s_signature", "s_directory", "kt_match", "kt_scan", "kt_loci", "v_closest", "v_cdf_sound", "v_fig6", "v_crucial", "e_eed", "e_example1", "e_separation", "b5_signatures_cdf", "o_asof", "o_frames", "o_gsets", "t_motif", "t_late", "t_reorder", "t_append", "s_depth", "s_safe", "v_two_sides", "v_multi", "v_at_least", "m_retune", "kt_uncertain_pattern", "kt_documents"]


@pytest.fixture(scope="module")
def con():
    if not os.path.isdir(DIR):
        pytest.skip("the given tables are not here")
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{DIR}/{t}.parquet')")
    return c


def plain(df):
    df = df[sorted(df.columns)].astype(object)
    df = df.where(df.notna(), None)
    return sorted(tuple(str(round(float(v), 6)) if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v) for v in row) for row in df.itertuples(index=False))


@pytest.mark.parametrize("name", FAST)
def test_query_equals_sql(spark, con, name):
    got, want = entry.queries()[name](spark, DIR).toPandas(), con.sql(entry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert plain(got) == plain(want)


def test_at_least_takes_all_positions(spark, tmp_path):
    from itertools import product
    from math import prod

    from probmatch.plans.method_queries import uncertain

    texts = ["the quick brown fox jumps over the lazy dog " * n for n in (1, 2)] + ["a", ""]
    spark.createDataFrame(list(enumerate(texts, 1)), "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    want = {}
    for r in uncertain(spark, str(tmp_path)).collect():
        own = [o.alts[0].p for o in r.overlay]
        if own:
            want[r.doc_id] = round(sum(prod(p if k else 1 - p for p, k in zip(own, kept)) for kept in product((0, 1), repeat=len(own)) if sum(kept) >= 3), 9)
            assert r.doc_id != 2 or 8 < len(own) < 20
    got = {r.doc_id: r.chance for r in entry.queries()["v_at_least"](spark, str(tmp_path)).collect()}
    assert got == pytest.approx(want)


def test_protein_sweep_runs_on_documents(spark, tmp_path):
    from probmatch.functions.alphabet import ALPHABETS
    from probmatch.operators import index
    from probmatch.plans.matching import kt_scan
    from probmatch.plans.method_queries import default_tau, patterns, uncertain

    item, path = "several quiet rivers cross the northern valley before they meet the sea", str(tmp_path)
    spark.createDataFrame([(3, item), (9, item[::-1])], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    spark.createDataFrame([(1, item), (2, "so " + item), (3, ""), (4, item[:40])], "doc_id long, text string").write.parquet(f"{path}/documents.parquet")
    rows = {(r.m, r.method): r.n for r in [*entry.queries()["w_len_prot"](spark, path).collect(), *entry.queries()["w_len_prot_long"](spark, path).collect()]}
    ix = index.build(uncertain(spark, path, "documents", "prot20"), ALPHABETS["prot20"])
    for m in (18, 50):
        want = kt_scan(ix, patterns(spark, path, ((1, 3, 10, m, 2, default_tau(m)),), "prot20"), exact="states").count()
        assert want > 0 and {n for (length, _), n in rows.items() if length == m} == {want}
    large = {(r.k, r.method): r.n for r in entry.queries()["w_k_dna_large"](spark, path).collect()}
    ix = index.build(uncertain(spark, path, "documents"), ALPHABETS["dna4"])
    for k in (3, 4):
        want = kt_scan(ix, patterns(spark, path, ((1, 3, 10, 18, k, default_tau(18)),)), exact="states").count()
        assert want > 0 and {n for (b, _), n in large.items() if b == k} == {want}


def test_registry():
    assert set(entry.oracle_sql()) <= set(entry.queries())
