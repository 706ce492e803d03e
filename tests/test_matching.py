"""The planned search against brute force over all windows and worlds."""

import itertools

import pytest
from pyspark.sql import functions as F

from probmatch.functions.alphabet import ALPHABETS
from probmatch.kernels import dp
from probmatch.operators import index, model
from probmatch.plans.matching import Pattern, kt_match, kt_scan, loci

DNA = ALPHABETS["dna4"]
TEXTS = ["The quick brown fox jumps over the lazy dog and runs away from the hounds", "A quick browm fox jumped over lazy dogs", "", None, "zz", "jumps over the lazy"]


@pytest.fixture(scope="module")
def texts(spark):
    return model.inject(model.certain(spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string"), DNA), DNA, theta=0.3, seed=3)


def brute(rows, x):
    out = {}
    for r in rows:
        alts = {o["pos"]: [(a["ch"], a["p"]) for a in o["alts"]] for o in r.overlay}
        m = len(x.p)
        for s in range(r.n):
            for n in range(max(1, m - x.k), m + x.k + 1):
                if s + n > r.n:
                    continue
                p = 0.0
                for w in itertools.product(*[alts.get(j, [(r.base[j], 1.0)]) for j in range(s, s + n)]):
                    q = 1.0
                    for _, v in w:
                        q *= v
                    p += q * (dp.distance(x.p, "".join(c for c, _ in w)) <= x.k)
                if p > x.tau:
                    out[r.doc_id, s, n] = round(p, 9)
    return out


@pytest.mark.parametrize(("at", "m", "k", "tau"), [(10, 9, 1, 0.05), (0, 8, 2, 0.2), (20, 6, 0, 0.0)])
def test_search_equals_all_worlds(texts, at, m, k, tau):
    rows = texts.collect()
    x = Pattern(1, rows[0].base[at : at + m], k, tau)
    truth = brute(rows, x)
    assert truth
    for q, core in ((4, 16), (3, 1 << 16)):
        ix = index.build(texts, DNA, q=q, core=core, halo=32)
        for options in ({}, {"signatures": False, "bounds": ()}, {"bounds": ("pert", "cdf")}, {"exact": "worlds", "bounds": ("closest",)}):
            got = {(r.doc_id, r.start, r.len) for r in kt_match(ix, [x], **options).collect()}
            assert got == set(truth), options
        exact = {(r.doc_id, r.start, r.len): round(r.prob, 9) for r in kt_match(ix, [x], want_prob=True).collect()}
        assert exact == truth
    assert {(r.doc_id, r.start, r.len) for r in kt_scan(ix, [x], exact="states").collect()} == set(truth)


def test_policies(texts):
    with pytest.raises(ValueError):
        Pattern(1, "AC", 2, 0.1)
    with pytest.raises(ValueError):
        Pattern(1, "ACGT", 1, 1.0)
    ix = index.build(texts, DNA)
    assert kt_match(ix, [Pattern(1, "ACXTACGT", 1, 0.0)]).count() == 0
    with pytest.raises(ValueError):
        kt_match(ix, [Pattern(1, "ACGT" * 3, 1, 0.0)], bounds=("other",))


def test_loci_merge(spark):
    m = spark.createDataFrame([(1, 7, 3, 5), (1, 7, 4, 5), (1, 7, 20, 4)], "query_id int, doc_id long, start int, len int")
    assert sorted((r.start, r.end, r.n) for r in loci(m).collect()) == [(3, 9, 2), (20, 24, 1)]


def test_model_round_trip(texts):
    long = model.to_long(texts)
    assert long.exceptAll(model.to_long(model.from_long(long))).count() == 0
    assert model.validate(texts).count() == 0
    bad = texts.withColumn("overlay", F.transform("overlay", lambda o: F.struct(o["pos"].alias("pos"), F.slice(o["alts"], 1, 1).alias("alts"))))
    assert model.validate(bad).where("problem = 'mass'").count() > 0
