"""Measures and experiment workloads over whole tables."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.alphabet import ALPHABETS
from ..operators import expected, index, model, tree
from ..oracles import fragments as sql
from ..sources.io import load, stored
from .matching import Pattern, default_tau, expand_starts, kt_match, kt_match_all, loci, mass_filter, probe, probes, prune, verify
from .method_queries import _DOC_CUTS, _E_CUT, _E_SQL, CONFIGS, KEYS, _bracket, bench_index, document_sql, documents_index, inside, keys, patterns, stage_counts, stored_index, uncertain
from .registry import query


_LOCI_SQL = """m AS (SELECT query_id, doc_id, start, start + len AS stop FROM hit), f AS (SELECT *, CASE WHEN start < max(stop) OVER (PARTITION BY query_id, doc_id ORDER BY start, stop ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) THEN 0 ELSE 1 END AS new FROM m),
l AS (SELECT *, sum(new) OVER (PARTITION BY query_id, doc_id ORDER BY start, stop ROWS UNBOUNDED PRECEDING) AS locus FROM f),
locus AS (SELECT query_id, doc_id, min(start)::INT AS start, max(stop)::INT AS "end", count(*)::BIGINT AS n FROM l GROUP BY query_id, doc_id, locus)"""


def _union(rows):
    out = None
    for r in rows:
        out = r if out is None else out.unionByName(r)
    return out


@query("c_matches", f"{_E_SQL} SELECT 'eed' AS semantics, count(*) FILTER (WHERE eed <= 4)::BIGINT AS n FROM e UNION ALL SELECT 'k_tau', count(*) FILTER (WHERE within > pow(0.5, 12))::BIGINT FROM e")
def c_matches(spark, sf_dir):
    ix, own = bench_index(spark, sf_dir), patterns(spark, sf_dir, _E_CUT)
    n = lambda rows, name: rows.agg(F.lit(name).alias("semantics"), F.count(F.lit(1)).alias("n"))
    return _union([n(expected.eed_scan(ix, own, 4.0), "eed"), n(kt_match(ix, own), "k_tau")])


@query("c_false_pos", f"{_E_SQL} SELECT doc_id, start, len FROM e WHERE eed <= 4 AND NOT coalesce(within, 0) > pow(0.5, 12)")
def c_false_pos(spark, sf_dir):
    ix, own = bench_index(spark, sf_dir), patterns(spark, sf_dir, _E_CUT)
    by = ["doc_id", "start", "len"]
    return expected.eed_scan(ix, own, 4.0).select(*by).join(kt_match(ix, own).select(*by), by, "left_anti")


@query("c_pr", f"""{_E_SQL}, truth AS (SELECT doc_id, start, len FROM e WHERE within > pow(0.5, 12)), eed AS (SELECT doc_id, start, len FROM e WHERE eed <= 4)
SELECT round((SELECT count(*) FROM truth SEMI JOIN eed USING (doc_id, start, len)) / (SELECT count(*) FROM truth), 6) AS recall, round((SELECT count(*) FROM eed SEMI JOIN truth USING (doc_id, start, len)) / (SELECT count(*) FROM eed), 6) AS precision""")
def c_pr(spark, sf_dir):
    """Recall and precision of the expected distance against the (k, tau) answer."""
    ix, own = bench_index(spark, sf_dir), patterns(spark, sf_dir, _E_CUT)
    by = ["doc_id", "start", "len"]
    truth = kt_match(ix, own).select(*by, F.lit(1).alias("t"))
    both = expected.eed_scan(ix, own, 4.0).select(*by, F.lit(1).alias("e")).join(truth, by, "full")
    hit = F.sum(F.when(F.col("e").isNotNull() & F.col("t").isNotNull(), 1).otherwise(0))
    return both.agg(F.round(hit / F.count("t"), 6).alias("recall"), F.round(hit / F.count("e"), 6).alias("precision"))


def position_counts(spark, ix, own):
    """Positions by stage: anchors raw and after each level, starts after the union bound, starts whose windows bounds leave
    to the exact pass."""
    found = probes(own, ix)
    raw = stored(probe(ix, found), "anchors")  # looked up once
    starts = stored(mass_filter(expand_starts(prune(ix, raw, found), found)), "starts")
    n = starts.groupBy("query_id").agg(F.count(F.lit(1)).alias("n")).withColumn("stage", F.lit("starts"))
    left = verify(ix, starts, own, everything=True, remote=False).where(F.col("decided_by").startswith("exact"))
    exact = left.groupBy("query_id").agg(F.countDistinct("doc_id", "start").alias("n")).withColumn("stage", F.lit("exact"))
    return _union([stage_counts(spark, ix, own, raw), n, exact]).select("query_id", "stage", "n")


@query("c_positions")
def c_positions(spark, sf_dir):
    """Positions to verify, over whole documents and the three default patterns."""
    return position_counts(spark, documents_index(spark, sf_dir), patterns(spark, sf_dir, _DOC_CUTS))


@query("c_bound_quality")
def c_bound_quality(spark, sf_dir):
    """Mean width, share decided, and how often the true value lies outside, by bound; the printed rule among them."""
    out = []
    for name, bounds, options in (("cdf", ("cdf",), {}), ("cdf_independent", ("cdf",), {"rule": "independent"}), ("pert_single", ("pert",), {"second": False}), ("pert", ("pert",), {}), ("both", ("pert", "cdf"), {})):
        rows = _bracket(spark, sf_dir, bounds, **options)
        out.append(rows.agg(F.lit(name).alias("bound"), F.count(F.lit(1)).alias("windows"), F.avg(F.col("prob_hi") - F.col("prob_lo")).alias("width"), F.avg((~F.col("decided_by").startswith("exact")).cast("double")).alias("decided"), F.sum((~inside()).cast("long")).alias("outside")))
    return _union(out)


@query("c_worlds", f"WITH {sql.source('dna4')}, {sql.positions('dna4')} SELECT src.doc_id, coalesce(u, 0)::DOUBLE AS log2_worlds FROM src LEFT JOIN (SELECT doc_id, count(*) AS u FROM zpos WHERE z >= 0 GROUP BY doc_id) USING (doc_id)")
def c_worlds(spark, sf_dir):
    """Number of possible worlds of each text, as a power of two."""
    log = F.aggregate("overlay", F.lit(0.0), lambda a, o: a + F.log2(F.size(o["alts"]).cast("double")))
    return uncertain(spark, sf_dir, "documents").select("doc_id", log.alias("log2_worlds"))


@query("c_tree")
def c_tree(spark, sf_dir):
    """Leaves and positions by level of the directory of whole documents, and of all levels."""
    return tree.shape(documents_index(spark, sf_dir)).cube("depth").agg(F.sum("nodes").alias("nodes"), F.sum("positions").alias("positions"), F.max("longest").alias("longest"))


def _counted(rows, **labels):
    return rows.agg(F.count(F.lit(1)).alias("n")).select(*(F.lit(v).alias(k) for k, v in labels.items()), "n")


def _counted_all(ix, searches):
    """The numbers of matches of (labels, patterns, options), a row for all with the same labels, by one pass over the texts."""
    found = kt_match_all(ix, [(own, options) for _, own, options in searches])
    alike: dict[tuple, list[int]] = {}
    for i, (labels, _, _) in enumerate(searches):
        alike.setdefault(tuple(labels.items()), []).append(i)
    label = lambda x: [F.lit(v).alias(c) for c, v in x]
    counts = (F.struct(*label(labels), F.count(F.when(F.col("search").isin(own), 1)).alias("n")) for labels, own in alike.items())
    return found.agg(F.array(*counts).alias("x")).select(F.explode("x").alias("x")).select("x.*")


#: Prefixes of the text, in eighths of the documents by id.
EIGHTHS = (1, 2, 4, 8)


def prefix(ix: index.Index, last: int) -> index.Index:
    """The index of the texts up to an id; the filter reaches all scans."""
    source = ix.source and replace(ix.source, texts=ix.source.texts.where(F.col("doc_id") <= last))
    return replace(ix, postings=ix.postings.where(F.col("doc_id") <= last), chunks=ix.chunks.where(F.col("doc_id") <= last), source=source)


def prefix_ends(spark, sf_dir) -> list[tuple[int, int]]:
    last = load(spark, sf_dir, "documents").agg(F.max("doc_id")).first()[0] or 0
    return [(e, last * e // 8) for e in EIGHTHS]


def loose_patterns(spark, u, k: int = 1, m: int = 15, loose: int = 6, most: int = 3) -> list[Pattern]:
    """The backbones of `most` windows of m characters with exactly `loose` uncertain ones, from different texts, the first
    of each text that has one: patterns whose own occurrence is that uncertain."""
    at = u.where(F.col("n") >= m).select("doc_id", "n", F.explode(F.transform("overlay", lambda o: o["pos"])).alias("at"))
    ahead = Window.partitionBy("doc_id").orderBy("at").rangeBetween(0, m - 1)
    some = at.withColumn("u", F.count(F.lit(1)).over(ahead)).where((F.col("u") == loose) & (F.col("at") + m <= F.col("n")))
    first = some.groupBy("doc_id").agg(F.min("at").alias("at")).orderBy("doc_id").limit(most)
    rows = u.select("doc_id", "base").join(F.broadcast(first), "doc_id").orderBy("doc_id")
    return [Pattern(i, r.base[r.at : r.at + m], k, default_tau(m)) for i, r in enumerate(rows.collect(), 1)]


def _semantics(alphabet):
    def f(spark, sf_dir):
        u = uncertain(spark, sf_dir, "documents", alphabet)
        own, whole, out = loose_patterns(spark, u), documents_index(spark, sf_dir, alphabet), []
        near = stored(keys(kt_match(whole, own)), "semantics-kt")
        by_mean = stored(expected.eed_scan(whole, own, 4.0).select(*KEYS), "semantics-eed")
        for e, last in prefix_ends(spark, sf_dir):
            a, b = (x.where(F.col("doc_id") <= last) for x in (near, by_mean))
            wrong = b.join(a, list(KEYS), "left_anti").agg(F.count(F.lit(1)).alias("false_positives"))
            counts = loci(a).agg(F.count(F.lit(1)).alias("k_tau")).crossJoin(loci(b).agg(F.count(F.lit(1)).alias("eed"))).crossJoin(wrong)  # one row each
            out.append(counts.select(F.lit(e).alias("eighths"), "k_tau", "eed", "false_positives"))
        return _union(out)

    return f


#: Loci by both semantics and the expected distance's false positives, over growing prefixes of whole documents; three
#: patterns of 15 with 6 uncertain characters, k = 1, an expected distance of 4.
query("w_semantics")(_semantics("dna4"))
query("w_semantics_prot")(_semantics("prot20"))

_METHODS = {n: CONFIGS[n] for n in ("b1_base", "b2_cdf", "b3_pert", "b4_signatures", "b5_signatures_cdf", "b6_signatures_pert", "b7_all")}
_METHOD_ROWS = ", ".join(f"('{c}')" for c in _METHODS)


@query("w_methods", document_sql(_DOC_CUTS[:1]) + f""", last AS (SELECT e, (SELECT max(doc_id) FROM documents) * e // 8 AS last FROM (VALUES {', '.join(f'({e})' for e in EIGHTHS)}) t(e))
SELECT e::INT AS eighths, m AS method, count(hit.doc_id)::BIGINT AS n FROM last CROSS JOIN (VALUES {_METHOD_ROWS}) t(m) LEFT JOIN hit ON doc_id <= last GROUP BY e, m""")
def w_methods(spark, sf_dir):
    """Matches by method over growing prefixes of whole documents; bench.py times them."""
    ix, own = documents_index(spark, sf_dir), patterns(spark, sf_dir, _DOC_CUTS[:1])
    return _union([_counted(kt_match(prefix(ix, last), own, **o), eighths=e, method=name) for e, last in prefix_ends(spark, sf_dir) for name, o in _METHODS.items()])


_THETAS = (0.04, 0.08, 0.16, 0.24, 0.32)


def retuned_index(spark, sf_dir, theta):
    """Whole documents with the given uncertainty raised or lowered."""
    if theta == 0.16:
        return documents_index(spark, sf_dir)
    u = uncertain(spark, sf_dir, "documents")
    return stored_index(spark, (sf_dir, "documents", "retuned", theta), model.retune(u, theta, ALPHABETS["dna4"], current=0.16), "dna4", q=6)


@query("w_theta")
def w_theta(spark, sf_dir):
    """Matches, shares decided by the bounds and their mean width, by method, as the share of uncertain characters moves."""
    out, own = [], patterns(spark, sf_dir, _DOC_CUTS[:1])
    for theta in _THETAS:
        ix = retuned_index(spark, sf_dir, theta)
        for name in ("b1_base", "b2_cdf", "b3_pert", "b4_signatures", "b5_signatures_cdf"):
            rows = kt_match(ix, own, **CONFIGS[name], everything=True)
            match = F.coalesce(F.col("prob"), F.col("prob_lo")) > default_tau(18)
            out.append(rows.agg(F.lit(theta).alias("theta"), F.lit(name).alias("method"), F.count(F.when(match, 1)).alias("n"), F.avg((~F.col("decided_by").startswith("exact")).cast("double")).alias("decided"), F.avg(F.col("prob_hi") - F.col("prob_lo")).alias("width")))
    return _union(out)


@query("w_scale")
def w_scale(spark, sf_dir):
    """Whole documents extended by their own distributions, bounds with and without signatures."""
    out, own = [], patterns(spark, sf_dir, _DOC_CUTS[:1])
    for factor in (1, 4, 16):
        u = model.extend(uncertain(spark, sf_dir, "documents"), ALPHABETS["dna4"], factor)
        ix = documents_index(spark, sf_dir) if factor == 1 else stored_index(spark, (sf_dir, "documents", "extended", factor), u, "dna4", q=6)
        out += [_counted(kt_match(ix, own, signatures=s, bounds=("cdf",)), factor=factor, signatures=s) for s in (False, True)]
    return _union(out)


@query("w_positions")
def w_positions(spark, sf_dir):
    """Positions by stage over growing prefixes of whole documents."""
    ix, own = documents_index(spark, sf_dir), patterns(spark, sf_dir, _DOC_CUTS[:1])
    return _union([position_counts(spark, prefix(ix, last), own).withColumn("eighths", F.lit(e)) for e, last in prefix_ends(spark, sf_dir)])


_SWEPT = ("b1_base", "b2_cdf", "b4_signatures", "b5_signatures_cdf")


def _sweep_cuts(lengths, budgets):
    return tuple((1 + i, 3, 10, m, k, default_tau(m)) for i, (m, k) in enumerate((m, k) for m in lengths for k in budgets))


def _sweep(alphabet, lengths, budgets, methods=_SWEPT, **options):
    def f(spark, sf_dir):
        ix = documents_index(spark, sf_dir, alphabet)
        own = patterns(spark, sf_dir, _sweep_cuts(lengths, budgets), alphabet)
        if not own:
            return spark.createDataFrame([], "m int, k int, method string, n long")
        return _counted_all(ix, [({"m": len(x.p), "k": x.k, "method": o}, [x], CONFIGS[o] | options) for x in own for o in methods])

    return f


def _sweep_sql(alphabet, lengths, budgets, methods=_SWEPT, checks=()):
    cuts = _sweep_cuts(lengths, budgets)
    return f"{document_sql(cuts, alphabet, checks=checks)} SELECT length(p)::INT AS m, k::INT AS k, o AS method, count(hit.doc_id)::BIGINT AS n FROM pat CROSS JOIN (VALUES {', '.join(f'({chr(39)}{o}{chr(39)})' for o in methods)}) t(o) LEFT JOIN hit ON hit.query_id = pat.query_id GROUP BY length(p), k, o"


#: Windows of 52 characters have up to millions of worlds; the configurations by worlds stay with them in all windows, as worlds
#: grow only while they lie within k edits. No window of two letters a position has more than 1 << 52.
query("w_len_dna", _sweep_sql("dna4", (10, 18, 30, 50), (2,)))(_sweep("dna4", (10, 18, 30, 50), (2,), max_worlds=1 << 52))
query("w_len_prot", _sweep_sql("prot20", (10, 18, 30), (2,)))(_sweep("prot20", (10, 18, 30), (2,)))
#: Windows of 52 characters have up to millions of worlds: none in SQL; the configurations without bounds enumerate 1,024 a
#: window at most and go over to states beyond.
query("w_len_dna_long")(_sweep("dna4", (50,), (2,), max_worlds=1 << 10))
query("w_len_prot_long")(_sweep("prot20", (50,), (2,), max_worlds=1 << 10))
#: In SQL worlds without a way back stop growing, as those of the larger budgets would be too many.
query("w_k_dna", _sweep_sql("dna4", (18,), (0, 1, 2, 3, 4), checks=(8, 11, 14, 17)))(_sweep("dna4", (18,), (0, 1, 2, 3, 4)))
#: The larger budgets alone.
query("w_k_dna_large")(_sweep("dna4", (18,), (3, 4)))
query("w_k_prot", _sweep_sql("prot20", (18,), (0, 1, 2, 3, 4)))(_sweep("prot20", (18,), (0, 1, 2, 3, 4)))


_LEAK_CUTS = tuple((i, i, 30, 18, 2, 2.0**-6) for i in range(1, 11))


@query("w_contamination", f"{document_sql(_LEAK_CUTS, 'lower26')},\n{_LOCI_SQL} SELECT query_id, doc_id, start, \"end\" FROM locus")
def w_contamination(spark, sf_dir):
    """Documents that hold an 18-letter cut of a benchmark item in noisy form, over the whole table."""
    own = patterns(spark, sf_dir, _LEAK_CUTS, "lower26")
    return loci(kt_match(documents_index(spark, sf_dir, "lower26"), own)).select("query_id", "doc_id", "start", "end")


@query("w_orders")
def w_orders(spark, sf_dir):
    """Order-status histories with a motif, by nation: histories per customer, ties broken by key."""
    status = ALPHABETS["status3"]
    rows = load(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("doc_id")).agg(F.sort_array(F.collect_list(F.struct("o_orderdate", "o_orderkey", "o_orderstatus"))).alias("h"))
    texts = rows.select("doc_id", F.array_join(F.transform("h", lambda x: x["o_orderstatus"]), "").alias("base"))
    ix = index.build(model.inject(texts, status), status, q=2)
    found = keys(kt_match(ix, [Pattern(1, "FFOOF", 1, 0.25)]))
    c = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("doc_id"), "c_nationkey")
    n = load(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_name")
    return found.join(c, "doc_id").join(F.broadcast(n), "c_nationkey").groupBy("n_name").agg(F.count(F.lit(1)).alias("matches"), F.countDistinct("doc_id").alias("customers"))


_LABEL_CUTS = ((1, 3, 20, 12, 1, 2.0**-8), (2, 9, 5, 12, 1, 2.0**-8))


@query("w_by_label", f"""{document_sql(_LABEL_CUTS)}, n AS (SELECT doc_id, count(*) AS matches FROM hit GROUP BY doc_id)
SELECT lang, quality, count(*)::BIGINT AS docs, sum(coalesce(matches, 0))::BIGINT AS matches FROM documents LEFT JOIN labels USING (doc_id) LEFT JOIN n USING (doc_id) GROUP BY ROLLUP (lang, quality)""")
def w_by_label(spark, sf_dir):
    """Match density by language and label over whole documents."""
    own, ix = patterns(spark, sf_dir, _LABEL_CUTS), documents_index(spark, sf_dir)
    n = kt_match(ix, own).groupBy("doc_id").agg(F.count(F.lit(1)).alias("matches"))
    docs = load(spark, sf_dir, "documents").select("doc_id", "lang").join(load(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id", "left").join(n, "doc_id", "left")
    return docs.rollup("lang", "quality").agg(F.count(F.lit(1)).alias("docs"), F.sum(F.coalesce("matches", F.lit(0))).alias("matches"))
