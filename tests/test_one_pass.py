"""Several searches, or measures of one, in one pass over whole documents."""

import pytest

import __spark_entry__ as entry
from probmatch.plans.matching import Pattern, kt_match, kt_match_all
from probmatch.plans.method_queries import CONFIGS, bench_index

ITEM = "several quiet rivers cross the northern valley before they meet the sea"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("tables"))
    spark.createDataFrame([(3, ITEM), (7, ITEM[::-1]), (9, ITEM[9:] + ITEM[:9])], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    texts = [(1, ITEM), (2, "so " + ITEM * 9), (3, ""), (4, ITEM[:40]), (5, None), (1 << 51, ITEM[::-1] * 2), (-8, ITEM * 2)]
    spark.createDataFrame(texts, "doc_id long, text string").write.parquet(f"{path}/documents.parquet")
    return path


@pytest.mark.parametrize("name", ["b_agree", "w_k_dna", "w_k_prot", "w_len_dna"])
def test_texts_are_read_once(spark, folder, name):
    """They used to be searched again for every configuration."""
    out = entry.queries()[name](spark, folder)
    rows = out.collect()
    assert len(rows) >= 7 and sum(r.n for r in rows) > 0
    assert out._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow") == 1


def test_all_searches_find_what_each_finds(spark, folder):
    ix = bench_index(spark, folder, table="documents", q=6)
    base = ix.chunks.where("doc_id = 1").first().base
    own = [Pattern(1, base[4:22], 2, 2.0**-18), Pattern(2, base[10:28], 1, 2.0**-6)]
    searches = [(own, CONFIGS["b1_base"]), (own[:1], CONFIGS["b5_signatures_cdf"]), (own[1:], {"sides": True}), ([Pattern(1, "NO", 1, 0.1)], {})]
    got = kt_match_all(ix, searches).collect()
    key = lambda r: (r.query_id, r.doc_id, r.start, r.len)
    for i, (patterns, options) in enumerate(searches):
        want = sorted(map(key, kt_match(ix, patterns, **options).collect()))
        assert sorted(key(r) for r in got if r.search == i) == want and (i == 3 or want)


def test_rows_of_bits_hold_the_table():
    """The cells of a column used to be numbers, whatever k was."""
    import numpy as np

    from probmatch.kernels import dp, worlds

    rng = np.random.default_rng(3)
    for m, k in ((5, 0), (18, 2), (30, 4), (31, 3), (62, 2), (63, 2)):
        p = rng.integers(0, 4, m)
        able = rng.random((80, m + k, 4)) < 0.04
        able[:, np.arange(m), p] |= rng.random((80, m)) < 0.93
        able[:9, m - 2 :] = False
        assert (dp.within(p, able, k) == (dp.closest(p, able) <= k)).all()
    dist = np.zeros((40, 8, 4))
    dist[:, :, 1] = dist[:, ::3, 2] = 0.5
    dist[:, 1::3, 1] = dist[:, 2::3, 1] = 1.0
    assert np.allclose(worlds.near(np.array([1, 2, 1, 0, 1, 2]), 2, dist), worlds.by_worlds(np.array([1, 2, 1, 0, 1, 2]), 2, dist)[1])


def test_texts_of_any_id_get_the_same_letters(spark):
    """Slices of the drawn positions, for ids from 0 on, and the hash itself for others."""
    from pyspark.sql import functions as F

    from probmatch.functions.alphabet import ALPHABETS
    from probmatch.operators import index, model

    for name in ("dna4", "lower26"):
        for ids in ((0, 3, 1000003, 1 << 48), (-5, 7), (2, 1 << 49)):
            texts = spark.createDataFrame([(i, ITEM * 7) for i in ids], "doc_id long, text string")
            new = index.on_demand(texts, ALPHABETS[name], theta=0.16, core=150).chunks
            old = index.build(model.inject(model.certain(texts, ALPHABETS[name]), ALPHABETS[name]), ALPHABETS[name], core=150).chunks
            full = lambda df: sorted(map(tuple, df.where(F.col("base") != "").collect()))
            assert full(new) == full(old) and len(full(new)) > 2


def test_whole_strings_are_decided_together(spark, monkeypatch):
    """Each row used to run through an automaton of its own."""
    import numpy as np
    import pandas as pd

    from probmatch.functions import sqlfn
    from probmatch.functions.alphabet import ALPHABETS
    from probmatch.kernels import automaton

    own = ALPHABETS["lower26"]
    names, calls = ["ivoryplum", "plum", "", "plumivory", "snow", "plvm"] * 3, []
    overlay = [[{"pos": j, "alts": [{"ch": c, "p": 0.75}, {"ch": "q", "p": 0.25}]} for j, c in enumerate(x) if (j + i) % 3 == 0] for i, x in enumerate(names)]
    p = ["plum", "ivory", "América"[:4].lower()] * 6
    f = lambda: sqlfn.kt_prob.func(*map(pd.Series, (["lower26"] * 18, p, names, overlay, [3] * 18)))
    want = [automaton.match_probability(automaton.build(own.codes(q), 3, 26), sqlfn._dist(b, o, own.letters), 3)[0, -1] for q, b, o in zip(p, names, overlay, strict=True)]
    monkeypatch.setattr(sqlfn, "MOST_WORLDS", 2)
    assert np.allclose(f(), want)
    monkeypatch.undo()
    monkeypatch.setattr(automaton, "match_probability", lambda *a: calls.append(a))
    assert np.allclose(f(), want) and not calls


@pytest.mark.parametrize("name", ["v_t_sweep", "c_positions", "s_descend_eq"])
def test_texts_are_not_cut_for_every_measure(spark, folder, monkeypatch, name):
    """Chunks of all texts used to be made, and shuffled where starts were many; anchors were looked up again."""
    from probmatch.operators import index

    looked = []
    monkeypatch.setattr(index, "_rows", lambda out: 1 / 0)
    from probmatch.plans import matching

    real = matching.look_up
    monkeypatch.setattr(matching, "look_up", lambda *a: looked.append(a) or real(*a))
    assert entry.queries()[name](spark, folder).count() > 0
    assert len(looked) == 1


def test_starts_meet_their_texts(spark, folder):
    from probmatch.plans.matching import expand_starts, mass_filter, probe, probes, verify

    ix = bench_index(spark, folder, table="documents", q=6)
    base = ix.chunks.where("doc_id = 1").first().base
    own = [Pattern(1, base[4:22], 2, 2.0**-18), Pattern(2, base[10:28], 1, 2.0**-6)]
    found = probes(own, ix)
    key = lambda df: sorted((r.query_id, r.doc_id, r.start, r.len) for r in df.collect())
    want = key(kt_match(ix, own))
    for few in (0, 1 << 20):
        assert key(verify(ix, mass_filter(expand_starts(probe(ix, found), found)), own, few=few)) == want and want


def test_windows_of_alike_searches_are_decided_once(monkeypatch):
    """Searches of one pattern with the same options used to decide the same windows again each."""
    import numpy as np

    from probmatch.functions.alphabet import ALPHABETS
    from probmatch.plans import matching

    rng = np.random.default_rng(5)
    dist = rng.random((40, 7, 4)) * (rng.random((40, 7, 4)) < 0.6)
    dist[:, :, 0] += 0.1
    dist /= dist.sum(axis=2, keepdims=True)
    doc, n, start = np.arange(40), np.full(40, 99), np.arange(40) * 2
    # bits: who asks for a window
    of = rng.integers(1, 4, 40)
    o, x = matching.Options((), exact="worlds"), Pattern(1, "ACGTA", 2, 0.2)
    seen, old = [], matching._decide_windows
    monkeypatch.setattr(matching, "_decide_windows", lambda *a: seen.append(len(a[2])) or old(*a))
    groups = [[(4, x, o)], [(6, Pattern(9, x.p, x.k, x.tau), o)]]
    got = [r for b in matching._decide_held(ALPHABETS["dna4"], groups, [(dist, doc, n, start, of)]) for r in b.to_pylist()]
    assert seen == [40]
    for number, query_id, bit in ((4, 1, 1), (6, 9, 2)):
        part = np.flatnonzero(of & bit)
        want = [r | {"search": number, "query_id": query_id} for _, b in old(x, ALPHABETS["dna4"], dist[part], doc[part], n[part], start[part], o) for r in b.to_pylist()]
        key = lambda r: (r["doc_id"], r["len"])
        mine = [r for r in got if r["search"] == number]
        assert want and sorted(map(key, mine)) == sorted(map(key, want)) and {r["query_id"] for r in mine} == {query_id}


def test_bits_of_a_side_give_its_bound():
    """The descent used to fill the cells of all tables one by one."""
    import numpy as np

    from probmatch.kernels import sigdp

    rng = np.random.default_rng(4)
    for m, k in ((0, 1), (1, 0), (6, 2), (30, 4), (62, 3)):
        pattern, text = rng.integers(0, 5, m), rng.integers(0, 4, (300, 16))
        text[:150, :m] = np.where(rng.random((150, min(m, 16))) < 0.8, pattern[:16] % 4, text[:150, :m])
        side, cells = sigdp.Side(pattern, k, 4), None
        state = side.begin(300)
        for a in (0, 8):
            want, cells = sigdp.side_bound(pattern, text[:, a : a + 8], k, cells)
            for j in range(a, a + 8):
                state = side.step(state, text[:, j])
            assert (side.bound(state) == want).all()
