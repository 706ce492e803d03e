"""All settings of s_selectivity take one pass over the texts."""

from pyspark.sql import functions as F

from probmatch.plans import registry
from probmatch.plans.method_queries import _DOC_CUTS, bench_index, patterns, stage_counts

SF = "/root/testdata/sf0.001"


def test_settings_share_one_pass_and_count_as_each_alone(spark):
    got = registry.QUERIES["s_selectivity"](spark, SF)
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("MapInArrow") == 2  # the look-up and the descent
    rows = {tuple(r)[:4]: r.n for r in got.collect()}
    assert len(rows) == 20
    for theta, bits, length in ((0.08, 2, 8), (0.16, 3, 8), (0.16, 2, 4)):
        ix = bench_index(spark, SF, table="documents", theta=theta, q=6, bits=bits, sig_len=length)
        for r in stage_counts(spark, ix, patterns(spark, SF, _DOC_CUTS[:1])).groupBy("stage").agg(F.sum("n").alias("n")).collect():
            assert rows.pop((theta, bits, length, r.stage)) == r.n
    assert len(rows) == 8
