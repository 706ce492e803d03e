"""Queries for the model, the certain substrate, the index, matching, verification and the rival semantics.

Each runs over whole tables. The SQL holds the truth by possible worlds: of all windows over `benchmark`, over `documents`
of the windows around the places where a piece of a pattern can stand.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import sqlfn
from ..functions.alphabet import ALPHABETS
from ..kernels import cdf, perturb
from ..operators import certain, expected, index, model
from ..oracles import fragments as sql
from ..sources.io import exists, fresh_path, load, spread, stored
from .matching import Pattern, UncertainPattern, anchor_chances, default_tau, expand_starts, frontier, kt_match, kt_match_all, kt_match_uncertain, kt_scan, loci, mass_filter, passed, passed_all, piece_grams, pieces, probe, probes, prune, top, verify, verify_all
from .registry import query

DNA = ALPHABETS["dna4"]
#: (query_id, item, from, length, k, tau): where the patterns are cut out of the benchmark.
CUTS = ((1, 3, 20, 18, 2, 2.0**-18), (2, 7, 50, 10, 1, 2.0**-10), (3, 9, 5, 15, 0, 0.0), (4, 11, 5, 12, 3, 2.0**-6), (5, 15, 12, 18, 2, 0.0))


def _only(*ids: int) -> list[tuple]:
    return [c for c in CUTS if c[0] in ids]


def texts(spark: SparkSession, sf_dir: str, table: str = "benchmark", alphabet: str = "dna4") -> DataFrame:
    key = "item_id" if table == "benchmark" else "doc_id"
    rows = load(spark, sf_dir, table).select(key, "text")
    return model.certain(spread(rows) if table == "documents" else rows, ALPHABETS[alphabet], key=key)


def uncertain(spark: SparkSession, sf_dir: str, table: str = "benchmark", alphabet: str = "dna4", theta: float = 0.16) -> DataFrame:
    return model.inject(texts(spark, sf_dir, table, alphabet), ALPHABETS[alphabet], theta=theta)


def patterns(spark: SparkSession, sf_dir: str, cuts: Sequence[tuple] = CUTS, alphabet: str = "dna4") -> list[Pattern]:
    own = {r.doc_id: r.base for r in texts(spark, sf_dir, "benchmark", alphabet).where(F.col("doc_id").isin([c[1] for c in cuts])).collect()}
    return [Pattern(q, own[item][a : a + n], k, tau) for q, item, a, n, k, tau in cuts if len(own.get(item, "")[a : a + n]) > k]


def pattern_sql(cuts: Sequence[tuple] = CUTS, source: str = "src") -> str:
    rows = ", ".join(f"({q}, {item}, {a}, {n}, {k}, {tau!r})" for q, item, a, n, k, tau in cuts)
    return f"pat AS (SELECT query_id, substr(base, a + 1, n) AS p, k, tau::DOUBLE AS tau FROM (VALUES {rows}) c(query_id, item, a, n, k, tau) JOIN {source} ON doc_id = item WHERE length(substr(base, a + 1, n)) > k)"


def bench_sql(theta: int = 16, alphabet: str = "dna4", cuts: Sequence[tuple] = CUTS) -> str:
    return f"WITH RECURSIVE {sql.uncertain(alphabet, 'benchmark', theta, 'item_id')},\n{pattern_sql(cuts)},\n{sql.worlds('(SELECT max(length(p) + k) FROM pat)')},\n{sql.matched()}"


_PIECES_SQL = """piece AS (SELECT query_id, p, k, i::INT AS number, (i * (length(p) // (k + 1)) + least(i, length(p) % (k + 1)))::INT AS "offset",
  substr(p, i * (length(p) // (k + 1)) + least(i, length(p) % (k + 1)) + 1, length(p) // (k + 1) + CASE WHEN i < length(p) % (k + 1) THEN 1 ELSE 0 END) AS piece FROM pat, range(0, 10) r(i) WHERE i <= k)"""


KEYS = ("query_id", "doc_id", "start", "len")
MATCH_SQL = bench_sql() + "\nSELECT query_id, doc_id, start, len FROM hit"
PROB_SQL = bench_sql() + "\nSELECT query_id, doc_id, start, len, round(prob, 9) AS prob FROM hit"


def document_sql(cuts: Sequence[tuple], alphabet: str = "dna4", theta: int = 16, width: int = 12, checks: tuple[int, ...] = ()) -> str:
    """hit over whole documents, for patterns cut out of the benchmark; pieces are looked up by their first letters. checks as in
    `sql.anchored`."""
    width = min(width, max(-(-n // (k + 1)) for _, _, _, n, k, _ in cuts))
    bench = sql.source(alphabet, "benchmark", "item_id").replace("src AS", "bsrc AS", 1)
    return f"WITH RECURSIVE {sql.uncertain(alphabet, 'documents', theta)},\n{bench},\n{pattern_sql(cuts, 'bsrc')},\n{_PIECES_SQL},\n{sql.letters_at(alphabet, width)},\n{sql.anchored(width, checks, max(k for *_, k, _ in cuts))}"


#: Folders of the indexes that this driver has stored.
_stored: dict[tuple, str] = {}


def stored_index(spark: SparkSession, key: tuple, u: DataFrame, alphabet: str, **options) -> index.Index:
    """The index of u, written to the shared folder at the first call and read at all later ones with the same key."""
    key = (spark.sparkContext.applicationId, *key, alphabet, *sorted(options.items()))
    if key not in _stored or not exists(spark, f"{_stored[key]}/meta"):
        ix = index.build(u, ALPHABETS[alphabet], **options)
        path = fresh_path(spark, "index")
        index.write(ix, path)
        _stored[key] = path
    return index.read(spark, _stored[key])


def bench_index(spark: SparkSession, sf_dir: str, *, table: str = "benchmark", theta: float = 0.16, alphabet: str = "dna4", **options) -> index.Index:
    """Of the benchmark it is stored; of documents, whose postings would take many times their disk, it is spelled on demand."""
    if table == "documents":
        rows = spread(load(spark, sf_dir, table).select(F.col("doc_id").cast("long").alias("doc_id"), "text"))
        return index.on_demand(rows, ALPHABETS[alphabet], theta=theta, **options)
    return stored_index(spark, (sf_dir, table, theta), uncertain(spark, sf_dir, table, alphabet, theta), alphabet, **options)


def documents_index(spark: SparkSession, sf_dir: str, alphabet: str = "dna4") -> index.Index:
    """Whole documents; 6-grams suit the default pieces of the small alphabet, 3-grams those of the large ones."""
    return bench_index(spark, sf_dir, table="documents", alphabet=alphabet, q=6 if alphabet == "dna4" else 3)


def keys(m: DataFrame) -> DataFrame:
    return m.select(*KEYS)


def with_prob(m: DataFrame) -> DataFrame:
    return m.select(*KEYS, F.round("prob", 9).alias("prob"))


def checked(rows: DataFrame, bad) -> DataFrame:
    """How many rows were looked at, and how many of them violate what should hold."""
    return rows.agg(F.count(F.lit(1)).alias("checked"), F.coalesce(F.sum(F.when(bad, 1).otherwise(0)), F.lit(0)).alias("violations"))


# --- model -----------------------------------------------------------------------------------------------------


@query("m_inject", f"""WITH {sql.source('dna4')}, {sql.positions('dna4')}
SELECT doc_id, length(base)::INT AS n, coalesce(u, 0)::BIGINT AS u, coalesce(s, 0)::BIGINT AS pos_sum, coalesce(h, 0)::BIGINT AS halves FROM src LEFT JOIN
(SELECT doc_id, count(*) AS u, sum(pos) AS s, count(*) FILTER (WHERE (z // 3) % 2 = 0) AS h FROM zpos WHERE z >= 0 GROUP BY doc_id) USING (doc_id)""")
def m_inject(spark, sf_dir):
    u = uncertain(spark, sf_dir, "documents")
    return u.select("doc_id", "n", F.size("overlay").cast("long").alias("u"), F.aggregate("overlay", F.lit(0).cast("long"), lambda a, o: a + o["pos"]).alias("pos_sum"), F.size(F.filter("overlay", lambda o: o["alts"][0]["p"] == 0.5)).cast("long").alias("halves"))


@query("m_long", f"WITH {sql.uncertain('dna4', 'benchmark', 16, 'item_id')} SELECT doc_id, pos::INT AS pos, ch, p FROM sym")
def m_long(spark, sf_dir):
    return model.to_long(model.from_long(model.to_long(uncertain(spark, sf_dir))))


@query("m_string_level", f"""WITH RECURSIVE {sql.uncertain('lower26', 'part', 16, 'p_partkey', 'p_name')},
w AS (SELECT doc_id, 1 AS len, ch AS world, p FROM sym WHERE pos = 0 UNION ALL SELECT w.doc_id, len + 1, world || ch, w.p * s.p FROM w JOIN sym s ON s.doc_id = w.doc_id AND s.pos = w.len)
SELECT w.doc_id, world, round(p, 12) AS p FROM w JOIN src ON src.doc_id = w.doc_id AND len = length(base)""")
def m_string_level(spark, sf_dir):
    lower = ALPHABETS["lower26"]
    u = model.inject(model.certain(load(spark, sf_dir, "part"), lower, key="p_partkey", text="p_name"), lower)
    return model.to_string_level(u.where("n > 0"), max_worlds=1 << 16).select("doc_id", "world", F.round("p", 12).alias("p"))


_AMBIG = "CASE WHEN pos % 10 = 0 THEN CASE ch WHEN 'A' THEN 'R' WHEN 'G' THEN 'R' ELSE 'Y' END ELSE ch END"


@query("m_ambig", f"""WITH {sql.source('dna4', 'benchmark', 'item_id')}, {sql.positions('dna4')},
a AS (SELECT doc_id, pos, unnest(CASE WHEN pos % 10 <> 0 THEN [ch] WHEN ch IN ('A', 'G') THEN ['A', 'G'] ELSE ['C', 'T'] END) AS ch, CASE WHEN pos % 10 = 0 THEN 0.5 ELSE 1.0 END::DOUBLE AS p FROM zpos)
SELECT doc_id, pos::INT AS pos, ch, p FROM a""")
def m_ambig(spark, sf_dir):
    coded = F.array_join(F.transform(F.filter(F.split("base", ""), lambda c: c != ""), lambda c, i: F.when(i % 10 == 0, F.when(c.isin("A", "G"), F.lit("R")).otherwise(F.lit("Y"))).otherwise(c)), "")
    return model.to_long(model.from_ambiguity_codes(texts(spark, sf_dir).select("doc_id", coded.alias("text")), {"R": "AG", "Y": "CT"}))


_RETUNED = (4, 8, 16, 24, 32)


def retune_sql(table: str, key: str) -> str:
    """Counts by share: positions below the scaled share of a second hash stay or become uncertain."""
    return f"""WITH {sql.source('dna4', table, key)}, {sql.positions('dna4')}, cur AS (SELECT count(*) FILTER (WHERE z >= 0) / count(*) AS c FROM zpos),
x AS (SELECT doc_id, pos, z, (doc_id * 7919 + pos * 104729 + 29) % 1000003 AS v FROM zpos), h AS (SELECT doc_id, pos, z, (((v * v) % 1000003) * v % 1000003) % 10000 AS h FROM x),
t AS (SELECT t, t / 100.0::DOUBLE AS theta, c FROM (VALUES {', '.join(f'({t})' for t in _RETUNED)}) a(t), cur),
k AS (SELECT t, doc_id, pos FROM h, t WHERE CASE WHEN theta <= c THEN z >= 0 AND h < floor(10000 * theta / c) ELSE z >= 0 OR h < floor(10000 * (theta - c) / (1 - c)) END)
SELECT t::INT AS theta_percent, (SELECT count(*) FROM zpos)::BIGINT AS n, count(*)::BIGINT AS u, sum(pos)::BIGINT AS pos_sum FROM k GROUP BY t"""


@query("m_retune", retune_sql("benchmark", "item_id"))
def m_retune(spark, sf_dir):
    """The given overlay raised and lowered: what is not touched stays."""
    u = uncertain(spark, sf_dir)
    out = None
    for t in _RETUNED:
        own = model.retune(u, t / 100, DNA)
        pos = F.aggregate("overlay", F.lit(0).cast("long"), lambda a, o: a + o["pos"])
        row = own.agg(F.lit(t).alias("theta_percent"), F.sum("n").alias("n"), F.sum(F.size("overlay")).alias("u"), F.sum(pos).alias("pos_sum"))
        out = row if out is None else out.union(row)
    return out


@query("m_extend", f"""WITH {sql.source('dna4', 'benchmark', 'item_id')}, {sql.positions('dna4')}, t AS (SELECT doc_id, c, length(base) AS n FROM src, range(4) t(c)),
p AS (SELECT doc_id, c, n, unnest(range(n)) AS j FROM t), x AS (SELECT *, ((doc_id * 4 + c) * 7919 + j * 104729 + 17) % 1000003 AS v FROM p),
y AS (SELECT doc_id, c, j, CASE WHEN c = 0 THEN j ELSE (((v * v) % 1000003) * v % 1000003) % n END AS at FROM x)
SELECT y.doc_id * 4 + c AS doc_id, count(*)::INT AS n, count(*) FILTER (WHERE z >= 0)::INT AS u, string_agg(ch, '' ORDER BY j) AS base FROM y JOIN zpos ON zpos.doc_id = y.doc_id AND zpos.pos = y.at GROUP BY y.doc_id, c""")
def m_extend(spark, sf_dir):
    """Four times the texts, drawn from their own distributions."""
    return model.extend(uncertain(spark, sf_dir), DNA, 4).select("doc_id", "n", F.size("overlay").alias("u"), "base")


@query("m_profile", f"""WITH {sql.source('dna4')}, {sql.positions('dna4')},
r AS (SELECT src.doc_id, any_value(length(base)) AS n, count(z) FILTER (WHERE z >= 0) AS u FROM src LEFT JOIN zpos USING (doc_id) GROUP BY src.doc_id),
s AS (SELECT doc_id, sum(n)::BIGINT AS n, sum(u)::BIGINT AS u, sum(2 * u)::BIGINT AS a FROM r GROUP BY ROLLUP (doc_id))
SELECT doc_id, n, u, a, CASE WHEN n > 0 THEN round(u / n, 9) ELSE 0 END::DOUBLE AS theta, CASE WHEN u > 0 THEN round(a / u, 9) ELSE 0 END::DOUBLE AS alpha FROM s""")
def m_profile(spark, sf_dir):
    return model.profile(uncertain(spark, sf_dir, "documents"))


@query("m_hotspots", f"""WITH {sql.source('dna4')}, {sql.positions('dna4')}, l AS (SELECT doc_id, pos FROM zpos WHERE z >= 0),
c AS (SELECT doc_id, pos, count(*) OVER (PARTITION BY doc_id ORDER BY pos RANGE BETWEEN CURRENT ROW AND 14 FOLLOWING) AS u, count(*) OVER (PARTITION BY doc_id) AS a FROM l)
SELECT c.doc_id, pos::INT AS start, u::BIGINT AS u FROM c JOIN src USING (doc_id) WHERE length(base) >= 15 AND pos + 15 <= length(base) AND u * length(base) > 30 * a""")
def m_hotspots(spark, sf_dir):
    return model.hotspots(uncertain(spark, sf_dir, "documents"), 15)


@query("m_validate", f"WITH {sql.source('dna4')}, {sql.positions('dna4')} SELECT count(*)::BIGINT AS checked, 0::BIGINT AS violations FROM zpos WHERE z >= 0")
def m_validate(spark, sf_dir):
    rows = index.validate(bench_index(spark, sf_dir, table="documents"))
    return rows.agg(F.coalesce(F.sum("checked"), F.lit(0)).alias("checked"), F.coalesce(F.sum("problems"), F.lit(0)).alias("violations"))


# --- certain substrate -----------------------------------------------------------------------------------------


@query("d_levenshtein", "SELECT p_partkey, levenshtein(lower(p_name), lower(p_type))::INT AS d FROM part")
def d_levenshtein(spark, sf_dir):
    return load(spark, sf_dir, "part").select("p_partkey", F.levenshtein(F.lower("p_name"), F.lower("p_type")).alias("d"))


@query("d_table", """WITH t AS (SELECT p_partkey, lower(coalesce(substr(p_type, 1, 3), '')) AS p, lower(coalesce(substr(p_name, 1, 5), '')) AS x FROM part)
SELECT p_partkey, i::INT AS i, j::INT AS j, levenshtein(substr(p, 1, i), substr(x, 1, j))::INT AS d FROM t, range(4) a(i), range(6) b(j) WHERE i <= length(p) AND j <= length(x)""")
def d_table(spark, sf_dir):
    """All cells of the distance table of each part's type and name, by their first letters."""
    head = lambda c, n: F.lower(F.coalesce(F.substring(c, 1, n), F.lit("")))
    t = load(spark, sf_dir, "part").select("p_partkey", head("p_type", 3).alias("p"), head("p_name", 5).alias("x"))
    return t.lateralJoin(sqlfn.DpCells(F.col("p").outer(), F.col("x").outer())).select("p_partkey", "i", "j", "d")


@query("d_prefix", """WITH t AS (SELECT p_partkey, lower(substr(p_type, 1, 6)) AS p, lower(p_name) AS x FROM part), n AS (SELECT p_partkey, levenshtein(p, substr(x, 1, n)) AS d, n FROM t, range(0, 200) r(n) WHERE n <= least(length(x), 2 * length(p)))
SELECT p_partkey, min(d)::INT AS d, arg_min(n, d * 1000 + n)::INT AS len FROM n GROUP BY p_partkey""")
def d_prefix(spark, sf_dir):
    t = load(spark, sf_dir, "part").select("p_partkey", F.lower(F.substring("p_type", 1, 6)).alias("p"), F.lower("p_name").alias("x"))
    return t.select("p_partkey", certain.prefix_distance(F.col("p"), F.col("x")).alias("d"), certain.best_prefix(F.col("p"), F.col("x")).alias("len"))




def piece_rows(spark: SparkSession, found: Sequence[Pattern]) -> DataFrame:
    rows = [(x.query_id, x.p, x.k, n, o, s) for x in found for n, o, s in pieces(x)]
    return spark.createDataFrame(rows, "query_id int, p string, k int, number int, offset int, piece string")


@query("d_pieces", f"WITH {sql.source('dna4', 'benchmark', 'item_id')}, {pattern_sql()}, {_PIECES_SQL} SELECT query_id, number, \"offset\", piece FROM piece")
def d_pieces(spark, sf_dir):
    return piece_rows(spark, patterns(spark, sf_dir)).select("query_id", "number", "offset", "piece")


_SCAN_SQL = f"""WITH {sql.source('dna4', 'benchmark', 'item_id')}, {pattern_sql()},
hit AS (SELECT query_id, doc_id, s::INT AS start, n::INT AS len, levenshtein(p, substr(base, s + 1, n))::INT AS d, base, p, k FROM src, pat, range(0, 1000) a(s), range(1, 40) b(n)
 WHERE n BETWEEN length(p) - k AND length(p) + k AND s + n <= length(base) AND levenshtein(p, substr(base, s + 1, n)) <= k)"""


@query("d_scan", _SCAN_SQL + " SELECT query_id, doc_id, start, len, d FROM hit")
def d_scan(spark, sf_dir):
    rows = [(x.query_id, x.p, x.k) for x in patterns(spark, sf_dir)]
    return certain.scan(texts(spark, sf_dir), spark.createDataFrame(rows, "query_id int, p string, k int"))


@query("d_search", _SCAN_SQL + " SELECT query_id, doc_id, start, len FROM hit")
def d_search(spark, sf_dir):
    return keys(kt_match(bench_index(spark, sf_dir, theta=0.0), patterns(spark, sf_dir)))


@query("d_qsample", _SCAN_SQL + " SELECT query_id, doc_id, start, len FROM hit WHERE query_id IN (1, 3, 5)")
def d_qsample(spark, sf_dir):
    own = [c for c in CUTS if c[0] in (1, 3, 5)]
    return keys(kt_match(bench_index(spark, sf_dir, theta=0.0, step=2), patterns(spark, sf_dir, own)))


@query("d_pigeonhole", _SCAN_SQL + " SELECT query_id, doc_id, start, len, true AS has_piece FROM hit")
def d_pigeonhole(spark, sf_dir):
    """Every match holds one of the pieces exactly."""
    near = d_scan(spark, sf_dir).join(texts(spark, sf_dir), "doc_id").withColumn("x", F.expr("substring(base, start + 1, len)"))
    cut = piece_rows(spark, patterns(spark, sf_dir)).select("query_id", "piece")
    return near.join(F.broadcast(cut), "query_id").groupBy("query_id", "doc_id", "start", "len").agg(F.max(F.col("x").contains(F.col("piece"))).alias("has_piece"))


@query("d_qgram_index", f"WITH {sql.source('lower26')} SELECT gram, count(*)::BIGINT AS n, count(DISTINCT doc_id)::BIGINT AS docs FROM (SELECT doc_id, substr(base, i + 1, 4) AS gram FROM (SELECT doc_id, base, unnest(range(length(base) - 3)) AS i FROM src)) GROUP BY gram")
def d_qgram_index(spark, sf_dir):
    ix = index.build(uncertain(spark, sf_dir, "documents", "lower26", 0.0), ALPHABETS["lower26"], signatures=False)
    return ix.postings.where(~F.col("gram").contains("$")).groupBy("gram").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("doc_id").alias("docs"))


@query("d_suffix", f"""WITH {sql.source('dna4', 'benchmark', 'item_id')}, s AS (SELECT doc_id, pos, substr(base, pos + 1, 12) AS prefix FROM (SELECT doc_id, base, unnest(range(length(base))) AS pos FROM src))
SELECT doc_id, pos::INT AS pos, prefix, row_number() OVER (PARTITION BY substr(prefix, 1, 2) ORDER BY prefix, doc_id, pos)::INT AS rank FROM s""")
def d_suffix(spark, sf_dir):
    return certain.suffix_prefixes(texts(spark, sf_dir), 12)


@query("d_short_piece", MATCH_SQL)
def d_short_piece(spark, sf_dir):
    return keys(kt_match(bench_index(spark, sf_dir, q=6), patterns(spark, sf_dir)))


@query("d_two_sided", f"""WITH {sql.source('dna4', 'benchmark', 'item_id')}, {pattern_sql()}, {_PIECES_SQL},
a AS (SELECT query_id, p, k, number, "offset" AS o, piece, doc_id, base, pos FROM piece, (SELECT doc_id, base, unnest(range(length(base))) AS pos FROM src) WHERE substr(base, pos + 1, length(piece)) = piece),
s AS (SELECT *, reverse(substr(p, 1, o)) AS lp, reverse(substr(base, greatest(1, pos - o - k + 1), least(pos, o + k))) AS lx, substr(p, o + length(piece) + 1) AS rp, substr(base, pos + length(piece) + 1, length(p) - o - length(piece) + k) AS rx FROM a)
SELECT query_id, number, doc_id, pos::INT AS pos, min(levenshtein(lp, substr(lx, 1, n))) FILTER (WHERE n <= length(lx))::INT AS dl, min(levenshtein(rp, substr(rx, 1, n))) FILTER (WHERE n <= length(rx))::INT AS dr
FROM s, range(0, 40) r(n) GROUP BY ALL""")
def d_two_sided(spark, sf_dir):
    at = certain.occurrences(texts(spark, sf_dir), piece_rows(spark, patterns(spark, sf_dir)))
    return certain.two_sided(at).select("query_id", "number", "doc_id", "pos", "dl", "dr")


# --- index -----------------------------------------------------------------------------------------------------


def gram_sql(q: int, table: str = "benchmark", key: str = "item_id", theta: int = 16) -> str:
    joins = " ".join(f"JOIN sym s{i} ON s{i}.doc_id = s0.doc_id AND s{i}.pos = s0.pos + {i}" for i in range(1, q))
    return f"WITH {sql.uncertain('dna4', table, theta, key)}, g AS (SELECT {' || '.join(f's{i}.ch' for i in range(q))} AS gram, s0.doc_id, s0.pos, {' * '.join(f's{i}.p' for i in range(q))} AS g_p FROM sym s0 {joins})"


def whole_grams(ix: index.Index) -> DataFrame:
    return ix.postings.where(~F.col("gram").contains("$"))


@query("i_grams", gram_sql(4) + " SELECT gram, doc_id, pos::INT AS pos, g_p FROM g")
def i_grams(spark, sf_dir):
    return whole_grams(bench_index(spark, sf_dir)).select("gram", "doc_id", "pos", "g_p")


@query("i_mass", f"WITH {sql.source('dna4')} SELECT sum(length(base))::BIGINT AS checked, 0::BIGINT AS violations FROM src")
def i_mass(spark, sf_dir):
    return index.mass(bench_index(spark, sf_dir, table="documents")).agg(F.sum("positions").alias("checked"), F.coalesce(F.sum("off"), F.lit(0)).alias("violations"))


_STATS_SQL = f"""WITH {sql.source('dna4')}, {sql.positions('dna4')},
a AS (SELECT doc_id, pos, ch AS b, CASE WHEN z >= 0 THEN substr('ACGT', (strpos('ACGT', ch) + z % 3) % 4 + 1, 1) END AS o, CASE WHEN z < 0 THEN 1.0 WHEN (z // 3) % 2 = 0 THEN 0.5 ELSE 0.75 END::DOUBLE AS p FROM zpos),
r AS (SELECT {', '.join(f'lead({c}, {i}) OVER w AS {c}{i}' for i in range(4) for c in 'bop')} FROM a WINDOW w AS (PARTITION BY doc_id ORDER BY pos)),
g AS (SELECT {' || '.join(f'CASE WHEN m & {1 << i} = 0 THEN b{i} ELSE o{i} END' for i in range(4))} AS gram, {' * '.join(f'CASE WHEN m & {1 << i} = 0 THEN p{i} ELSE 1 - p{i} END' for i in range(4))} AS g_p FROM r, range(16) t(m) WHERE b3 IS NOT NULL)
SELECT gram, count(*)::BIGINT AS n_positions, round(sum(g_p), 6) AS sum_p FROM g WHERE gram IS NOT NULL GROUP BY gram"""


@query("i_stats", _STATS_SQL)
def i_stats(spark, sf_dir):
    ix = index.build(uncertain(spark, sf_dir, "documents"), DNA, signatures=False)
    return index.stats(ix).select("gram", "n_positions", F.round("sum_p", 6).alias("sum_p"))


def growth(u: DataFrame, q: int) -> DataFrame:
    """Postings counted against those of a certain index, and the predicted factor."""
    p = model.profile(u).where("doc_id IS NULL").select(F.lit(q).alias("q"), "theta", "alpha")
    certain_rows = u.select(F.greatest(F.lit(0), F.col("n") - q + 1).alias("c")).agg(F.sum("c").alias("certain"))
    rows = whole_grams(index.build(u, DNA, q=q, signatures=False)).agg(F.count(F.lit(1)).alias("postings"))
    both = p.crossJoin(certain_rows).crossJoin(rows)  # one row each
    return both.select("q", "postings", "certain", F.round(F.col("postings") / F.col("certain"), 6).alias("ratio"), F.round(F.pow(F.col("alpha") * F.col("theta") + 1 - F.col("theta"), F.lit(q)), 6).alias("predicted"))


def growth_sql(q: int, table: str, key: str) -> str:
    ways = " * ".join(f"lead(c, {i}) OVER w" for i in range(q))
    return f"""(WITH {sql.source('dna4', table, key)}, {sql.positions('dna4')}, t AS (SELECT round(count(*) FILTER (WHERE z >= 0) / count(*), 9) AS theta FROM zpos), c AS (SELECT sum(greatest(0, length(base) - {q - 1}))::BIGINT AS certain FROM src),
n AS (SELECT sum(ways)::BIGINT AS n FROM (SELECT {ways} AS ways FROM (SELECT doc_id, pos, CASE WHEN z >= 0 THEN 2 ELSE 1 END AS c FROM zpos) WINDOW w AS (PARTITION BY doc_id ORDER BY pos)))
SELECT {q} AS q, n AS postings, certain, round(n / certain, 6) AS ratio, round(pow(2 * theta + 1 - theta, {q}), 6) AS predicted FROM t, c, n)"""


@query("i_growth", growth_sql(4, "documents", "doc_id"))
def i_growth(spark, sf_dir):
    return growth(uncertain(spark, sf_dir, "documents"), 4)


@query("i_qsweep", " UNION ALL ".join(growth_sql(q, "benchmark", "item_id") for q in (2, 3, 4, 6)))
def i_qsweep(spark, sf_dir):
    out = None
    for q in (2, 3, 4, 6):
        row = growth(uncertain(spark, sf_dir), q)
        out = row if out is None else out.unionByName(row)
    return out


_SIX = "SELECT substr(base, 31, 6) AS s FROM src WHERE doc_id = 5"


@query("i_exact_occ", f"{gram_sql(6)} SELECT doc_id, pos::INT AS pos, sum(g_p) AS prob FROM g WHERE gram = ({_SIX}) GROUP BY ALL")
def i_exact_occ(spark, sf_dir):
    """Chance of a piece longer than q at each position: the matching substrings with no edit."""
    own = patterns(spark, sf_dir, ((1, 5, 30, 6, 0, 0.0),))
    return kt_match(bench_index(spark, sf_dir), own, want_prob=True).select("doc_id", F.col("start").alias("pos"), "prob")


@query("i_roundtrip", gram_sql(4) + " SELECT gram, count(*)::BIGINT AS n FROM g GROUP BY gram")
def i_roundtrip(spark, sf_dir):
    ix = index.write(index.build(uncertain(spark, sf_dir), DNA), fresh_path(spark, "index"))
    return whole_grams(ix).groupBy("gram").agg(F.count(F.lit(1)).alias("n"))


# --- signatures ------------------------------------------------------------------------------------------------


@query("s_codes", "SELECT * FROM (VALUES " + ", ".join(f"('{n}', '{c}', {1 + i % 3})" for n in ("dna4", "prot20") for i, c in enumerate(ALPHABETS[n].letters)) + ") t(alphabet, ch, code)")
def s_codes(spark, sf_dir):
    rows = [(n, c, h) for n in ("dna4", "prot20") for c, h in zip(ALPHABETS[n].letters, ALPHABETS[n].hashes(), strict=True)]
    return spark.createDataFrame(rows, "alphabet string, ch string, code int")


def _side_sql(level: int) -> str:
    left = f"list_sum([coalesce(c[pos - {8 * level} - i], 0) * (4 ** (7 - i))::BIGINT for i in range(8) if pos - {8 * level} - i >= 1])::BIGINT AS l{level}"
    return f"{left}, list_sum([coalesce(c[pos + {5 + 8 * level} + i], 0) * (4 ** (7 - i))::BIGINT for i in range(8)])::BIGINT AS r{level}"


_SIG_SQL = f"""WITH {sql.source('dna4', 'benchmark', 'item_id')}, {sql.positions('dna4')},
h AS (SELECT doc_id, list(CASE WHEN z >= 0 THEN 0 ELSE [1, 2, 3, 1][strpos('ACGT', ch)] END ORDER BY pos) AS c FROM zpos GROUP BY doc_id),
raw AS (SELECT doc_id, pos, {', '.join(map(_side_sql, range(3)))} FROM (SELECT doc_id, c, unnest(range(len(c))) AS pos FROM h)),
side AS (SELECT doc_id, pos, {', '.join(f'coalesce({s}{i}, 0)::BIGINT AS {s}{i}' for i in range(3) for s in 'lr')} FROM raw)"""
_SIDES = [f"{s}{i}" for i in range(3) for s in "lr"]


@query("s_signature", _SIG_SQL + f" SELECT doc_id, pos::INT AS pos, {', '.join(f'{c}::INT AS {c}' for c in _SIDES)} FROM side")
def s_signature(spark, sf_dir):
    return bench_index(spark, sf_dir).postings.select("doc_id", "pos", *_SIDES).distinct()


@query("s_tag", _SIG_SQL + " SELECT l0 * 65536 + r0 AS tag, count(*)::BIGINT AS n FROM side GROUP BY tag")
def s_tag(spark, sf_dir):
    rows = bench_index(spark, sf_dir).postings.select("doc_id", "pos", F.shiftleft(F.col("l0").cast("long"), 16).bitwiseOR(F.col("r0").cast("long")).alias("tag")).distinct()
    return rows.groupBy("tag").agg(F.count(F.lit(1)).alias("n"))


_TREE_SQL = f"""{_SIG_SQL}, s AS (SELECT * FROM (WITH RECURSIVE {sql.symbols('dna4')} SELECT * FROM sym)),
g AS (SELECT a.ch || b.ch || c.ch || d.ch AS gram, a.doc_id, a.pos, {', '.join(f'l{i} * 65536 + r{i} AS tag{i}' for i in range(3))} FROM s a JOIN s b ON b.doc_id = a.doc_id AND b.pos = a.pos + 1 JOIN s c ON c.doc_id = a.doc_id AND c.pos = a.pos + 2 JOIN s d ON d.doc_id = a.doc_id AND d.pos = a.pos + 3 JOIN side e ON e.doc_id = a.doc_id AND e.pos = a.pos),
t AS (SELECT *, CASE WHEN count(*) OVER (PARTITION BY gram, tag0) <= 3 THEN 1 WHEN count(*) OVER (PARTITION BY gram, tag0, tag1) <= 3 THEN 2 ELSE 3 END::INT AS depth FROM g)"""


@query("s_directory", f"{_TREE_SQL} SELECT gram, tag0, tag1, tag2, count(*)::BIGINT AS n_positions, max(depth) AS depth FROM t GROUP BY gram, tag0, tag1, tag2")
def s_directory(spark, sf_dir):
    return index.directory(bench_index(spark, sf_dir))


@query("s_depth", f"{_TREE_SQL} SELECT gram, doc_id, pos::INT AS pos, depth FROM t")
def s_depth(spark, sf_dir):
    """The level on which each stored posting's list hangs: at most three positions, or the last level."""
    return whole_grams(bench_index(spark, sf_dir)).select("gram", "doc_id", "pos", F.col("depth").cast("int").alias("depth"))


def code_string(x):
    """Signature codes of lower-case letters as digits 1 ... 3."""
    letters = "abcdefghijklmnopqrstuvwxyz"
    return F.translate(F.lower(F.regexp_replace(x, "[^A-Za-z]", "")), letters, "".join(str(1 + i % 3) for i in range(26)))


_PLAIN_SQL = "lower(regexp_replace({x}, '[^A-Za-z]', '', 'g'))"
_CODE_SQL = "translate(lower(regexp_replace({x}, '[^A-Za-z]', '', 'g')), 'abcdefghijklmnopqrstuvwxyz', '" + "".join(str(1 + i % 3) for i in range(26)) + "')"


@query("s_dist", f"SELECT p_partkey, levenshtein({_CODE_SQL.format(x='p_name')}, {_CODE_SQL.format(x='p_type')})::INT AS d FROM part")
def s_dist(spark, sf_dir):
    return load(spark, sf_dir, "part").select("p_partkey", sqlfn.signature_distance(code_string(F.col("p_name")), code_string(F.col("p_type"))).alias("d"))


@query("s_lemma1", f"SELECT p_partkey, levenshtein({_PLAIN_SQL.format(x='p_name')}, {_PLAIN_SQL.format(x='p_type')})::INT AS d, levenshtein({_CODE_SQL.format(x='p_name')}, {_CODE_SQL.format(x='p_type')})::INT AS s, true AS holds FROM part")
def s_lemma1(spark, sf_dir):
    """The distance of signatures never exceeds that of the strings."""
    plain = lambda c: F.lower(F.regexp_replace(c, "[^A-Za-z]", ""))
    rows = load(spark, sf_dir, "part").select("p_partkey", F.levenshtein(plain("p_name"), plain("p_type")).alias("d"), sqlfn.signature_distance(code_string(F.col("p_name")), code_string(F.col("p_type"))).alias("s"))
    return rows.withColumn("holds", F.col("s") <= F.col("d"))


@query("s_lemma2", """WITH c AS (SELECT r_regionkey AS k, i, j, levenshtein(substr(r_name, 1, i), substr(reverse(r_name), 1, j)) AS d FROM region, range(0, 40) a(i), range(0, 40) b(j) WHERE i <= length(r_name) AND j <= length(r_name))
SELECT count(*)::BIGINT AS checked, count(*) FILTER (WHERE abs(y.d - x.d) > 1 OR (y.i > x.i AND y.j > x.j AND y.d < x.d))::BIGINT AS violations FROM c x JOIN c y ON x.k = y.k AND ((y.i = x.i + 1 AND y.j = x.j) OR (y.i = x.i AND y.j = x.j + 1) OR (y.i = x.i + 1 AND y.j = x.j + 1))""")
def s_lemma2(spark, sf_dir):
    """Neighbouring cells differ by one at most and diagonals never fall."""
    pairs = load(spark, sf_dir, "region").select(F.col("r_regionkey").alias("k"), F.col("r_name").alias("p"), F.reverse("r_name").alias("x"))
    cells = pairs.lateralJoin(sqlfn.DpCells(F.col("p").outer(), F.col("x").outer())).select("k", "i", "j", "d")
    other = cells.select(F.col("k").alias("k2"), F.col("i").alias("i2"), F.col("j").alias("j2"), F.col("d").alias("d2"))
    step = lambda a, b: (F.col("i2") == F.col("i") + a) & (F.col("j2") == F.col("j") + b)
    near = cells.join(other, (F.col("k") == F.col("k2")) & (step(1, 0) | step(0, 1) | step(1, 1)))
    diagonal = (F.col("i2") > F.col("i")) & (F.col("j2") > F.col("j"))
    return checked(near, (F.abs(F.col("d2") - F.col("d")) > 1) | (diagonal & (F.col("d2") < F.col("d"))))


def stage_counts(spark: SparkSession, ix: index.Index, own: Sequence[Pattern], raw: DataFrame | None = None) -> DataFrame:
    """Anchors that the probes find (raw, if they have been looked up), and those left when the tree is cut off after each level;
    one pass."""
    found = probes(own, ix)
    names = spark.createDataFrame([(x.number, x.pattern.query_id) for x in found], "probe int, query_id int")
    rows = passed(ix, probe(ix, found) if raw is None else raw, found).join(F.broadcast(names), "probe")
    return _by_stage(rows, ix.levels, "query_id")


def _by_stage(rows: DataFrame, levels: int, by: str) -> DataFrame:
    n = rows.groupBy(by).agg(*(F.count(F.when(F.col("passed") >= i, 1)).alias(f"s{i}") for i in range(levels + 1)))
    label = lambda i: F.lit("raw" if i == 0 else f"level{i}")
    return n.select(by, F.explode(F.array(*(F.struct(label(i).alias("stage"), F.col(f"s{i}").alias("n")) for i in range(levels + 1)))).alias("x")).select(by, "x.stage", "x.n")


def stage_counts_all(spark: SparkSession, ixs: Sequence[index.Index], own: Sequence[Pattern]) -> DataFrame:
    """(setting, stage, n): `stage_counts` of all patterns together by each of several indexes of the same texts that aren't
    stored; the texts are read once."""
    first = probes(own, ixs[0])
    ways = [(ix, [replace(x, number=i * len(first) + x.number) for x in first]) for i, ix in enumerate(ixs)]
    keys = spark.createDataFrame([(i, x.number, x.key) for i, (_, found) in enumerate(ways) for x in found], "setting int, probe int, key string")
    rows = index.look_up_all(ixs, sorted({x.key for x in first}))
    hit = rows.withColumnRenamed("setting", "of").join(F.broadcast(keys), (F.col("of") == F.col("setting")) & F.col("gram").startswith(F.col("key"))).drop("of", "setting", "key")
    return _by_stage(passed_all(ways, hit).withColumn("setting", F.floor(F.col("probe") / len(first)).cast("int")), ixs[0].levels, "setting")


@query("s_descend")
def s_descend(spark, sf_dir):
    return stage_counts(spark, documents_index(spark, sf_dir), patterns(spark, sf_dir, _DOC_CUTS))


@query("s_descend_eq")
def s_descend_eq(spark, sf_dir):
    """Postings that the walk of the trees and the frontier by level leave, and those that only one of them does."""
    ix = documents_index(spark, sf_dir)
    found = probes(patterns(spark, sf_dir, _DOC_CUTS), ix)
    raw = stored(probe(ix, found), "anchors")  # read by both, looked up once
    by = ["probe", "gram", "doc_id", "pos"]
    both = prune(ix, raw, found).select(*by, F.lit(1).alias("walk")).join(frontier(ix, raw, found).select(*by, F.lit(1).alias("level")), by, "full")
    return both.groupBy("probe").agg(F.count("walk").alias("walk"), F.count("level").alias("frontier"), F.sum((F.col("walk").isNull() | F.col("level").isNull()).cast("long")).alias("differ"))


def _kept_starts(ix: index.Index, own: Sequence[Pattern], way) -> DataFrame:
    found = probes(own, ix)
    return expand_starts(way(ix, probe(ix, found), found), found)


@query("s_side_bound", _SCAN_SQL + " SELECT query_id, doc_id, start, len, d, true AS kept, true AS kept_by_level FROM hit")
def s_side_bound(spark, sf_dir):
    """Signatures of certain texts: every true match keeps an anchor, in both forms of the descent."""
    ix, own, out = bench_index(spark, sf_dir, theta=0.0), patterns(spark, sf_dir), d_scan(spark, sf_dir)
    for name, way in (("kept", prune), ("kept_by_level", frontier)):
        kept = _kept_starts(ix, own, way).select("query_id", "doc_id", "start", F.lit(True).alias(name))
        out = out.join(kept, ["query_id", "doc_id", "start"], "left").withColumn(name, F.coalesce(name, F.lit(False)))
    return out


@query("s_safe", MATCH_SQL.replace("start, len FROM hit", "start, len, true AS kept FROM hit"))
def s_safe(spark, sf_dir):
    """Every match of the exhaustive scan has its start left after pruning."""
    ix, own = bench_index(spark, sf_dir), patterns(spark, sf_dir)
    kept = mass_filter(_kept_starts(ix, own, prune)).withColumn("kept", F.lit(True))
    return keys(kt_scan(ix, own, exact="states", bounds=("closest",))).join(kept, ["query_id", "doc_id", "start"], "left").withColumn("kept", F.coalesce("kept", F.lit(False)))


@query("s_selectivity")
def s_selectivity(spark, sf_dir):
    """Anchors of whole documents that each level leaves, by share of uncertain characters, bits, length and levels."""
    settings = ((0.08, 2, 8), (0.16, 2, 8), (0.24, 2, 8), (0.16, 3, 8), (0.16, 2, 4))
    first = bench_index(spark, sf_dir, table="documents", q=6)
    ixs = [replace(first, bits=bits, sig_len=length, source=replace(first.source, theta=theta)) for theta, bits, length in settings]
    n = stage_counts_all(spark, ixs, patterns(spark, sf_dir, _DOC_CUTS[:1]))
    names = spark.createDataFrame([(i, *x) for i, x in enumerate(settings)], "setting int, theta double, bits int, length int")
    return n.join(F.broadcast(names), "setting").select("theta", "bits", "length", "stage", "n")


# --- matching --------------------------------------------------------------------------------------------------


@query("kt_match", PROB_SQL)
def kt_match_query(spark, sf_dir):
    return with_prob(kt_match(bench_index(spark, sf_dir), patterns(spark, sf_dir), want_prob=True))


_DOC_CUTS = ((1, 3, 20, 18, 2, default_tau(18)), (2, 7, 30, 18, 2, default_tau(18)), (3, 9, 5, 18, 2, default_tau(18)))


@query("kt_documents", document_sql(_DOC_CUTS) + " SELECT query_id, doc_id, start, len FROM hit")
def kt_documents(spark, sf_dir):
    """The flagship search: whole documents by their stored index, default m, k and tau."""
    return keys(kt_match(documents_index(spark, sf_dir), patterns(spark, sf_dir, _DOC_CUTS)))


@query("kt_sides", document_sql(_DOC_CUTS) + " SELECT query_id, doc_id, start, len FROM hit")
def kt_sides(spark, sf_dir):
    """The same, with the union bound over what both sides of an anchor allow."""
    return keys(kt_match(documents_index(spark, sf_dir), patterns(spark, sf_dir, _DOC_CUTS), sides=True))


@query("kt_scan", PROB_SQL)
def kt_scan_query(spark, sf_dir):
    return with_prob(kt_scan(bench_index(spark, sf_dir), patterns(spark, sf_dir), exact="states", bounds=("closest",), want_prob=True))


@query("kt_tau0", PROB_SQL + " WHERE query_id = 5")
def kt_tau0(spark, sf_dir):
    return with_prob(kt_match(bench_index(spark, sf_dir), patterns(spark, sf_dir, _only(5)), want_prob=True))


@query("kt_k0", PROB_SQL + " WHERE query_id = 3")
def kt_k0(spark, sf_dir):
    return with_prob(kt_match(bench_index(spark, sf_dir), patterns(spark, sf_dir, _only(3)), want_prob=True))


@query("kt_multi", MATCH_SQL)
def kt_multi(spark, sf_dir):
    """All patterns in one pass, with list lengths to choose the probes by."""
    ix, own = bench_index(spark, sf_dir), patterns(spark, sf_dir)
    asked = ix.postings.where(F.col("gram").isin(piece_grams(own, ix))).groupBy("gram").agg(F.count(F.lit(1)).alias("n"))
    return keys(kt_match(ix, own, stats={r.gram: r.n for r in asked.collect()}))  # a row for each gram of the pieces


@query("kt_certain", _SCAN_SQL + " SELECT query_id, doc_id, start, len, 1.0::DOUBLE AS prob FROM hit")
def kt_certain(spark, sf_dir):
    return with_prob(kt_match(bench_index(spark, sf_dir, theta=0.0), patterns(spark, sf_dir), want_prob=True))


@query("kt_default_tau", "SELECT p_partkey, length(p_name)::INT AS m, pow(0.5, length(p_name))::DOUBLE AS tau FROM part")
def kt_default_tau(spark, sf_dir):
    """The default threshold for each part's name as a pattern."""
    m = F.length("p_name")
    return load(spark, sf_dir, "part").select("p_partkey", m.alias("m"), default_tau(m).alias("tau"))


_LONG_CUTS = _only(1, 2, 3, 5)


def _starts(spark: SparkSession, sf_dir: str) -> DataFrame:
    ix = bench_index(spark, sf_dir)
    found = probes(patterns(spark, sf_dir, _LONG_CUTS), ix)
    return expand_starts(probe(ix, found), found)


_STARTS_SQL = f"""{gram_sql(4)}, {pattern_sql(_LONG_CUTS)}, {_PIECES_SQL},
s AS (SELECT piece.query_id, g.doc_id, g_p, tau, unnest(range(greatest(0, g.pos - "offset" - pat.k), greatest(0, g.pos - "offset" + pat.k) + 1)) AS start FROM g JOIN piece ON gram = substr(piece, 1, 4) JOIN pat ON pat.query_id = piece.query_id),
u AS (SELECT query_id, doc_id, start::INT AS start, sum(g_p) AS mass, max(tau) AS tau FROM s GROUP BY ALL)"""


@query("kt_starts", _STARTS_SQL + " SELECT query_id, doc_id, start, round(mass, 9) AS mass FROM u")
def kt_starts(spark, sf_dir):
    return _starts(spark, sf_dir).select("query_id", "doc_id", "start", F.round("mass", 9).alias("mass"))


@query("kt_mass", _STARTS_SQL + " SELECT query_id, doc_id, start FROM u WHERE mass > tau")
def kt_mass(spark, sf_dir):
    return mass_filter(_starts(spark, sf_dir))


@query("kt_closest", bench_sql(cuts=[(*c[:5], 0.0) for c in CUTS]) + " SELECT query_id, doc_id, start, len FROM hit")
def kt_closest(spark, sf_dir):
    """Windows with a world within k edits: those the nearest-world filter leaves."""
    own = patterns(spark, sf_dir, [(*c[:5], 0.0) for c in CUTS])
    return keys(kt_scan(bench_index(spark, sf_dir), own, exact="states", bounds=("closest",)))


@query("kt_loci", f"""{bench_sql()},
m AS (SELECT query_id, doc_id, start, start + len AS stop FROM hit), f AS (SELECT *, CASE WHEN start < max(stop) OVER (PARTITION BY query_id, doc_id ORDER BY start, stop ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) THEN 0 ELSE 1 END AS new FROM m),
l AS (SELECT *, sum(new) OVER (PARTITION BY query_id, doc_id ORDER BY start, stop ROWS UNBOUNDED PRECEDING) AS locus FROM f)
SELECT query_id, doc_id, min(start)::INT AS start, max(stop)::INT AS "end", count(*)::BIGINT AS n FROM l GROUP BY query_id, doc_id, locus""")
def kt_loci(spark, sf_dir):
    return loci(kt_match(bench_index(spark, sf_dir), patterns(spark, sf_dir)))


@query("kt_top", f"{bench_sql()}, r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY round(prob, 9) DESC, doc_id, start, len) AS rank FROM hit) SELECT query_id, doc_id, start, len, round(prob, 9) AS prob, rank::INT AS rank FROM r WHERE rank <= 5")
def kt_top(spark, sf_dir):
    return top(kt_match_query(spark, sf_dir), 5).withColumn("rank", F.col("rank").cast("int"))


_WHOLE = f"""WITH RECURSIVE {sql.uncertain('lower26', 'part', 16, 'p_partkey', 'p_name')}, q AS (SELECT r_regionkey AS region, lower(regexp_replace(r_name, '[^A-Za-z]', '', 'g')) AS p FROM region),
w AS (SELECT doc_id, 1 AS len, ch AS world, p FROM sym WHERE pos = 0 UNION ALL SELECT w.doc_id, len + 1, world || ch, w.p * s.p FROM w JOIN sym s ON s.doc_id = w.doc_id AND s.pos = w.len)"""


@query("kt_whole_join", _WHOLE + """ SELECT region, w.doc_id, round(sum(w.p), 9) AS prob FROM w JOIN src ON src.doc_id = w.doc_id AND len = length(base) JOIN q ON abs(length(base) - length(q.p)) <= 6
WHERE levenshtein(world, q.p) <= 6 GROUP BY ALL HAVING sum(w.p) > 0.01""")
def kt_whole_join(spark, sf_dir):
    """Probabilistic similarity join of whole short strings: a range join on length, then the exact chance."""
    lower = ALPHABETS["lower26"]
    a = model.inject(model.certain(spread(load(spark, sf_dir, "part").select("p_partkey", "p_name")), lower, key="p_partkey", text="p_name"), lower)
    b = load(spark, sf_dir, "region").select(F.col("r_regionkey").alias("region"), F.lower(F.regexp_replace("r_name", "[^A-Za-z]", "")).alias("p"))
    near = a.join(F.broadcast(b), F.abs(F.col("n") - F.length("p")) <= 6)
    chance = sqlfn.kt_prob(F.lit("lower26"), F.col("p"), F.col("base"), F.col("overlay"), F.lit(6))
    return near.withColumn("prob", F.round(chance, 9)).where("prob > 0.01").select("region", "doc_id", "prob")


_UNSURE = ((1, 9, 5, 10, 1, 0.0),)


@query("kt_uncertain_pattern", f"""WITH RECURSIVE {sql.uncertain('dna4', 'benchmark', 16, 'item_id')}, {pattern_sql(_UNSURE).replace("pat AS", "one AS", 1)},
pat AS (SELECT 1 AS query_id, p, k, tau FROM one UNION ALL SELECT 2, substr(p, 1, 4) || translate(substr(p, 5, 1), 'ACGT', 'CGTA') || substr(p, 6), k, tau FROM one), {sql.worlds('11')}, {sql.matched()}
SELECT doc_id, start, len, round(sum(prob * CASE query_id WHEN 1 THEN 0.75 ELSE 0.25 END), 9) AS prob FROM hit GROUP BY ALL HAVING sum(prob * CASE query_id WHEN 1 THEN 0.75 ELSE 0.25 END) > 0.001""")
def kt_uncertain_pattern(spark, sf_dir):
    """A pattern whose fifth letter is uncertain."""
    [x] = patterns(spark, sf_dir, _UNSURE)
    other = DNA.letters[(DNA.code(x.p[4]) + 1) % 4]
    letters = tuple({c: 0.75, other: 0.25} if i == 4 else {c: 1.0} for i, c in enumerate(x.p))
    return kt_match_uncertain(bench_index(spark, sf_dir), UncertainPattern(letters, x.k, 0.001)).select("doc_id", "start", "len", F.round("prob", 9).alias("prob"))


# --- verification ----------------------------------------------------------------------------------------------


@query("v_exact_worlds", PROB_SQL)
def v_exact_worlds(spark, sf_dir):
    return with_prob(kt_match(bench_index(spark, sf_dir), patterns(spark, sf_dir), bounds=("closest",), exact="worlds", want_prob=True))


@query("v_exact_states", PROB_SQL)
def v_exact_states(spark, sf_dir):
    return with_prob(kt_match(bench_index(spark, sf_dir), patterns(spark, sf_dir), bounds=(), exact="states", want_prob=True))


def _bracket(spark: SparkSession, sf_dir: str, bounds: Sequence[str], cuts: Sequence[tuple] = CUTS, **options) -> DataFrame:
    """Bounds of every window that a world brings within k edits, decided or not, beside the exact chance."""
    ix = bench_index(spark, sf_dir)
    own = patterns(spark, sf_dir, cuts)
    adjacent = stored(kt_scan(ix, [Pattern(x.query_id, x.p, x.k, 0.0) for x in own], exact="states", bounds=("closest",), want_prob=True).select(*KEYS, F.col("prob").alias("true")), "adjacent")
    starts = adjacent.select("query_id", "doc_id", "start").distinct()
    return verify(ix, starts, own, bounds=bounds, everything=True, **options).select(*KEYS, "prob", "prob_lo", "prob_hi", "decided_by").join(adjacent, list(KEYS))


def inside() -> Column:
    return (F.col("prob_lo") <= F.col("true") + 1e-9) & (F.col("prob_hi") >= F.col("true") - 1e-9)


_ADJACENT_SQL = bench_sql(cuts=[(*c[:5], 0.0) for c in CUTS]) + " SELECT query_id, doc_id, start, len, round(prob, 9) AS prob, true AS inside FROM hit"

for _name, _bounds in (("v_cdf_sound", ("cdf",)), ("v_thm2", ("closest", "cdf")), ("v_cdf_brackets", ("closest", "pert", "cdf")), ("v_pert_lo", ("pert",)), ("v_pert_hi", ("closest", "pert"))):
    query(_name, _ADJACENT_SQL)(lambda spark, sf_dir, b=_bounds: _bracket(spark, sf_dir, b).select(*KEYS, F.round("true", 9).alias("prob"), inside().alias("inside")))


@query("v_fig6", "SELECT * FROM (VALUES (0, 0.0, 0.0), (1, 0.42, 0.42), (2, 0.85, 1.0)) t(j, lo, hi)")
def v_fig6(spark, sf_dir):
    """The worked cell: CAT against C and four characters G .1, A .4, T .5, by the rule that takes neighbours as independent."""
    import numpy as np

    loose = np.array([0.4, 0.0, 0.1, 0.5])
    lo, hi = cdf.bounds_table(np.array(DNA.codes("CAT")), np.stack([[0.0, 1.0, 0.0, 0.0], *[loose] * 4])[None], 2, "independent")
    return spark.createDataFrame([(j, round(float(lo[0, 3, 4, j]), 9), round(float(hi[0, 3, 4, j]), 9)) for j in range(3)], "j int, lo double, hi double")


_SIDE_CUT = ((1, 7, 50, 10, 2, 0.0),)


@query("v_two_sides", f"""WITH RECURSIVE {sql.uncertain('dna4', 'benchmark', 16, 'item_id')}, {pattern_sql(_SIDE_CUT)}, {_PIECES_SQL}, {sql.worlds('9')},
n AS (SELECT doc_id, length(base) AS n FROM src),
a AS (SELECT number, k, w.doc_id, start AS pos, start + length(piece) AS stop, n, w.p AS g_p, reverse(substr(piece.p, 1, "offset")) AS lp, substr(piece.p, "offset" + length(piece) + 1) AS rp FROM w JOIN piece ON len = length(piece) AND world = piece JOIN n ON n.doc_id = w.doc_id),
l AS (SELECT number, a.doc_id, a.pos, least(k + 1, (SELECT min(levenshtein(lp, substr(reverse(world), 1, x.i))) FROM range(0, 12) x(i) WHERE x.i <= length(world))) AS d, w.p FROM a JOIN w ON w.doc_id = a.doc_id AND w.start + w.len = a.pos AND w.len = least(a.pos, length(lp) + k)
  UNION ALL SELECT number, doc_id, pos, least(k + 1, length(lp)), 1.0 FROM a WHERE least(pos, length(lp) + k) = 0),
r AS (SELECT number, a.doc_id, a.pos, least(k + 1, (SELECT min(levenshtein(rp, substr(world, 1, x.i))) FROM range(0, 12) x(i) WHERE x.i <= length(world))) AS d, w.p FROM a JOIN w ON w.doc_id = a.doc_id AND w.start = a.stop AND w.len = least(a.n - a.stop, length(rp) + k)
  UNION ALL SELECT number, doc_id, pos, least(k + 1, length(rp)), 1.0 FROM a WHERE least(n - stop, length(rp) + k) = 0),
ld AS (SELECT number, doc_id, pos, d, sum(p) AS p FROM l GROUP BY ALL), rd AS (SELECT number, doc_id, pos, d, sum(p) AS p FROM r GROUP BY ALL)
SELECT a.number, a.doc_id, a.pos::INT AS pos, round(coalesce(sum(ld.p * rd.p * g_p) FILTER (WHERE ld.d + rd.d <= k), 0), 9) AS prob, true AS inside
FROM a JOIN ld ON ld.number = a.number AND ld.doc_id = a.doc_id AND ld.pos = a.pos JOIN rd ON rd.number = a.number AND rd.doc_id = a.doc_id AND rd.pos = a.pos GROUP BY a.number, a.doc_id, a.pos""")
def v_two_sides(spark, sf_dir):
    """Chance that both sides of every anchor lie within k edits together, and whether the sides' bounds hold it."""
    ix, own = bench_index(spark, sf_dir), patterns(spark, sf_dir, _SIDE_CUT)
    found = probes(own, ix)
    # of a gram longer than its piece all endings count
    at = probe(ix, found).groupBy("probe", "doc_id", "chunk", "pos").agg(F.sum("g_p").alias("g_p"))
    out = anchor_chances(ix, at, found, exact=True)
    holds = (F.col("lo") <= F.col("prob") + 1e-9) & (F.col("hi") >= F.col("prob") - 1e-9)
    return out.select(F.col("probe").alias("number"), "doc_id", "pos", F.round("prob", 9).alias("prob"), holds.alias("inside"))


_V_CUT = ((1, 9, 5, 10, 2, 0.0),)


@query("v_worlds", f"""WITH RECURSIVE {sql.uncertain('dna4', 'benchmark', 16, 'item_id')}, {pattern_sql(_V_CUT)}, {sql.worlds('10')}
SELECT doc_id, start::INT AS start, count(*)::BIGINT AS worlds, count(*) FILTER (WHERE levenshtein(world, (SELECT p FROM pat)) <= 2)::BIGINT AS adjacent, min(levenshtein(world, (SELECT p FROM pat)))::INT AS closest, max(levenshtein(world, (SELECT p FROM pat)))::INT AS farthest FROM w WHERE len = 10 GROUP BY ALL""")
def v_worlds(spark, sf_dir):
    """Worlds of every window of the pattern's length: adjacent ones, the closest and the farthest distance."""
    [x] = patterns(spark, sf_dir, _V_CUT)
    m = len(x.p)
    at = F.explode(F.sequence(F.lit(0), F.col("n") - m)).alias("start")
    rows = uncertain(spark, sf_dir).where(F.col("n") >= m).select("doc_id", "base", "overlay", at)
    inside = F.transform(F.filter("overlay", lambda o: (o["pos"] >= F.col("start")) & (o["pos"] < F.col("start") + m)), lambda o: F.struct((o["pos"] - F.col("start")).alias("pos"), o["alts"].alias("alts")))
    wins = rows.select("doc_id", "start", F.substring(F.col("base"), F.col("start") + 1, F.lit(m)).alias("b"), inside.alias("o"))
    worlds = wins.lateralJoin(sqlfn.PossibleWorlds(F.col("b").outer(), F.col("o").outer()))
    d = F.levenshtein("world", F.lit(x.p))
    return worlds.groupBy("doc_id", "start").agg(F.count(F.lit(1)).alias("worlds"), F.sum(F.when(d <= x.k, 1).otherwise(0)).alias("adjacent"), F.min(d).alias("closest"), F.max(d).alias("farthest"))


@query("v_closest", f"""WITH RECURSIVE {sql.uncertain('dna4', 'benchmark', 16, 'item_id')}, {pattern_sql(_V_CUT)}, {sql.worlds('10')}
SELECT doc_id, start::INT AS start, min(levenshtein(world, (SELECT p FROM pat)))::INT AS d FROM w WHERE len = 10 GROUP BY ALL""")
def v_closest(spark, sf_dir):
    """Distance of the closest world from the optimistic table, for every window of the pattern's length."""
    import numpy as np
    import pyarrow as pa

    from ..kernels import dp
    from ..kernels.windows import windows
    from ..operators.index import chunk_of

    [x] = patterns(spark, sf_dir, _V_CUT)
    m, codes = len(x.p), np.array(DNA.codes(x.p))

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                doc, c, lo, n = (batch.column(j)[i].as_py() for j in range(4))
                dense = chunk_of((lo, batch.column(4)[i].as_py(), batch.column(5)[i].as_py(), batch.column(6)[i].as_py(), batch.column(7)[i].as_py()), DNA.letters).dense()
                start = np.arange(c * index.CORE, max(c * index.CORE, min(n - m + 1, (c + 1) * index.CORE)))
                d = dp.closest(codes, windows(dense, start - lo, m) > 0)[:, m] if len(start) else np.array([], np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(start), doc, np.int64)), pa.array(start.astype(np.int32)), pa.array(d.astype(np.int32))], names=["doc_id", "start", "d"])

    return index.cut(uncertain(spark, sf_dir)).mapInArrow(run, "doc_id long, start int, d int")


def _spelled() -> list[dict[str, float]]:
    return [{"C": 1.0}] + [{"G": 0.1, "A": 0.4, "T": 0.5}] * 3


@query("v_crucial", "SELECT * FROM (VALUES ('lower', 0.7), ('upper', 0.98), ('crucial', 2.0), ('distance', 1.0)) t(what, value)")
def v_crucial(spark, sf_dir):
    """The worked example of both perturbation bounds."""
    x = _spelled()
    rows = [("lower", perturb.lower("CAT", x, 2, "CATT")), ("upper", perturb.upper_of("CAT", "CTGA", x, 2)), ("crucial", float(len(perturb.crucial("CAT", "CATT", x)))), ("distance", float(perturb.near_world("CAT", x)[0]))]
    return spark.createDataFrame([(a, round(b, 9)) for a, b in rows], "what string, value double")


@query("v_remote")
def v_remote(spark, sf_dir):
    """Of the windows that some world takes beyond k edits, those for which one is among t drawn worlds."""
    out = None
    for t in (1, 2, 5, 10, 11):
        rows = _bracket(spark, sf_dir, ("pert",), _only(2, 4), t=t, second=False).where(F.col("true") < 1 - 1e-12)
        row = rows.agg(F.lit(t).alias("t"), F.count(F.lit(1)).alias("windows"), F.count(F.when(F.col("prob_hi") < 1, 1)).alias("found"))
        out = row if out is None else out.union(row)
    return out


@query("v_p0t", "SELECT t::INT AS t, p / 10.0::DOUBLE AS p0, round(pow(p / 10.0, t), 9)::DOUBLE AS miss FROM (VALUES (1), (5), (10), (11)) a(t), (VALUES (5), (6), (9)) b(p)")
def v_p0t(spark, sf_dir):
    rows = spark.createDataFrame([(t, p / 10) for t in (1, 5, 10, 11) for p in (5, 6, 9)], "t int, p0 double")
    return rows.select("t", "p0", F.round(F.pow("p0", F.col("t")), 9).alias("miss"))


@query("v_at_least", f"""WITH RECURSIVE {sql.source('dna4', 'benchmark', 'item_id')}, {sql.positions('dna4')},
e AS (SELECT doc_id, row_number() OVER (PARTITION BY doc_id ORDER BY pos) AS i, CASE WHEN (z // 3) % 2 = 0 THEN 0.5 ELSE 0.75 END::DOUBLE AS p FROM zpos WHERE z >= 0),
f AS (SELECT doc_id, 0::BIGINT AS i, 0.0::DOUBLE AS f1, 0.0::DOUBLE AS f2, 0.0::DOUBLE AS f3 FROM (SELECT DISTINCT doc_id FROM e)
  UNION ALL SELECT f.doc_id, e.i, p + (1 - p) * f1, p * f1 + (1 - p) * f2, p * f2 + (1 - p) * f3 FROM f JOIN e ON e.doc_id = f.doc_id AND e.i = f.i + 1)
SELECT doc_id, round(arg_max(f3, i), 9)::DOUBLE AS chance FROM f GROUP BY doc_id""")
def v_at_least(spark, sf_dir):
    """Chance that three or more of all uncertain positions of a text keep their backbone letter."""
    return uncertain(spark, sf_dir).where(F.size("overlay") > 0).select("doc_id", F.round(_at_least_three(F.col("overlay")), 9).alias("chance"))


def _at_least_three(overlay):
    """A fold over the positions: the chances that at least 0, 1, 2 and 3 of those so far keep their letter."""
    start = F.array(F.lit(1.0), F.lit(0.0), F.lit(0.0), F.lit(0.0))
    fold = F.aggregate(F.transform(overlay, lambda o: o["alts"][0]["p"]), start, lambda f, p: F.transform(f, lambda x, i: F.when(i == 0, x).otherwise(p * F.get(f, i - 1) + (1 - p) * x)))
    return F.element_at(fold, 4)


_T_VALUES = (1, 3, 5, 7, 9, 11, 15, 21)


@query("v_multi", bench_sql(cuts=[(*c[:5], 0.0) for c in CUTS if c[0] in (2, 4)]) + " SELECT t::INT AS t, (SELECT count(*) FROM hit)::BIGINT AS checked, 0::BIGINT AS violations, 0::BIGINT AS worse FROM (VALUES (1), (5), (11)) a(t)")
def v_multi(spark, sf_dir):
    """Bounds from many initial worlds over all windows: none fails, and joining worlds is never worse than the best one."""
    out = None
    for t in (1, 5, 11):
        single = _bracket(spark, sf_dir, ("pert",), _only(2, 4), t=t, second=False).select(*KEYS, F.col("prob_lo").alias("lo1"), F.col("prob_hi").alias("hi1"))
        rows = _bracket(spark, sf_dir, ("pert",), _only(2, 4), t=t).join(single, list(KEYS))
        worse = (F.col("prob_lo") < F.col("lo1") - 1e-9) | (F.col("prob_hi") > F.col("hi1") + 1e-9)
        row = checked(rows, ~inside()).crossJoin(rows.agg(F.sum(F.when(worse, 1).otherwise(0)).alias("worse"))).select(F.lit(t).alias("t"), "checked", "violations", "worse")  # one row each
        out = row if out is None else out.union(row)
    return out


@query("v_t_sweep")
def v_t_sweep(spark, sf_dir):
    """Windows of whole documents that perturbation bounds decide, and their mean width, by the number of drawn worlds."""
    ix, own = documents_index(spark, sf_dir), patterns(spark, sf_dir, _DOC_CUTS[:1])
    found = probes(own, ix)
    starts = stored(mass_filter(expand_starts(prune(ix, probe(ix, found), found), found)), "starts")
    values = (*_T_VALUES, "adaptive")
    rows = verify_all(ix, starts, own, [{"bounds": ("closest", "pert"), "t": t, "everything": True, "remote": False} for t in values]).where("decided_by <> 'closest_world'")
    # a row for each value, also where no window is left
    by = rows.groupBy("search").agg(F.count(F.lit(1)).alias("windows"), F.avg((~F.col("decided_by").startswith("exact")).cast("double")).alias("decided"), F.avg(F.col("prob_hi") - F.col("prob_lo")).alias("width"))
    names = spark.createDataFrame([(i, str(t)) for i, t in enumerate(values)], "search int, t string")
    return names.join(F.broadcast(by), "search", "left").select("t", F.coalesce("windows", F.lit(0)).alias("windows"), "decided", "width")


@query("v_adaptive", MATCH_SQL)
def v_adaptive(spark, sf_dir):
    return keys(kt_match(bench_index(spark, sf_dir), patterns(spark, sf_dir), bounds=("closest", "pert"), t="adaptive"))


@query("v_choose", " UNION ALL ".join(f"(SELECT {t} AS theta_percent, * FROM ({bench_sql(t, cuts=_only(2))} SELECT query_id, doc_id, start, len FROM hit))" for t in (16, 32)))
def v_choose(spark, sf_dir):
    """Bounds chosen by the share of uncertain characters."""
    out = None
    for t in (16, 32):
        rows = keys(kt_match(bench_index(spark, sf_dir, theta=t / 100), patterns(spark, sf_dir, _only(2)), bounds="auto")).withColumn("theta_percent", F.lit(t))
        out = rows if out is None else out.union(rows)
    return out


@query("v_sample", bench_sql(cuts=[(*c[:5], 0.0) for c in CUTS if c[0] == 2]) + " SELECT query_id, doc_id, start, len, round(prob, 9) AS prob, true AS inside FROM hit")
def v_sample(spark, sf_dir):
    """Chances estimated from drawn worlds: the interval holds the true one (it may miss once in a million windows)."""
    rows = _bracket(spark, sf_dir, (), _only(2), exact="sample", draws=2000, delta=1e-6)
    return rows.select(*KEYS, F.round("true", 9).alias("prob"), inside().alias("inside"))


@query("v_cascade", MATCH_SQL)
def v_cascade(spark, sf_dir):
    return keys(kt_match(bench_index(spark, sf_dir), patterns(spark, sf_dir), bounds=("closest", "cdf")))


@query("v_both", MATCH_SQL)
def v_both(spark, sf_dir):
    return keys(kt_match(bench_index(spark, sf_dir), patterns(spark, sf_dir), bounds=("closest", "pert", "cdf")))


# --- expected distance -----------------------------------------------------------------------------------------

_E_CUT = ((1, 9, 5, 12, 2, 2.0**-12),)
_E_SQL = f"""WITH RECURSIVE {sql.uncertain('dna4', 'benchmark', 16, 'item_id')}, {pattern_sql(_E_CUT)}, {sql.worlds('14')},
e AS (SELECT query_id, doc_id, start::INT AS start, len::INT AS len, sum(w.p * levenshtein(world, q.p)) AS eed, sum(w.p) FILTER (WHERE levenshtein(world, q.p) <= k) AS within FROM w JOIN pat q ON len BETWEEN length(q.p) - k AND length(q.p) + k GROUP BY ALL)"""


@query("e_eed", _E_SQL + " SELECT doc_id, start, len, round(eed, 6) AS eed FROM e WHERE eed <= 4 AND len = 12")
def e_eed(spark, sf_dir):
    return expected.eed_scan(bench_index(spark, sf_dir), patterns(spark, sf_dir, _E_CUT), 4.0, lens="same", method="worlds").select("doc_id", "start", "len", F.round("eed", 6).alias("eed"))


@query("e_match", _E_SQL + " SELECT doc_id, start, len, round(eed, 6) AS eed FROM e WHERE eed <= 4")
def e_match(spark, sf_dir):
    return expected.eed_scan(bench_index(spark, sf_dir), patterns(spark, sf_dir, _E_CUT), 4.0).select("doc_id", "start", "len", F.round("eed", 6).alias("eed"))


@query("e_bounds", _E_SQL + " SELECT doc_id, start, len, round(eed, 6) AS eed, true AS inside FROM e WHERE eed <= 5 AND len = 12")
def e_bounds(spark, sf_dir):
    rows = expected.eed_scan(bench_index(spark, sf_dir), patterns(spark, sf_dir, _E_CUT), 5.0, lens="same", bounds=True)
    return rows.select("doc_id", "start", "len", F.round("eed", 6).alias("eed"), ((F.col("lo") <= F.col("eed") + 1e-9) & (F.col("hi") >= F.col("eed") - 1e-9)).alias("inside"))


@query("e_example1", f"""WITH {sql.source('lower26', 'part', 'p_partkey', 'p_name')}, {sql.positions('lower26')}
SELECT src.doc_id, round(coalesce(sum(CASE WHEN z < 0 THEN 0 WHEN (z // 25) % 2 = 0 THEN 0.5 ELSE 0.25 END), 0), 9)::DOUBLE AS eed FROM src LEFT JOIN zpos USING (doc_id) GROUP BY src.doc_id""")
def e_example1(spark, sf_dir):
    """Expected number of letters in which each uncertain part name differs from its likeliest spelling."""
    lower = ALPHABETS["lower26"]
    u = model.inject(model.certain(load(spark, sf_dir, "part"), lower, key="p_partkey", text="p_name"), lower)
    own = F.transform("overlay", lambda o: o["alts"][0]["p"])
    return u.select("doc_id", F.round(expected.eed_additive(own), 9).alias("eed"))


@query("e_separation", f"""WITH RECURSIVE {sql.uncertain('lower26', 'part', 16, 'p_partkey', 'p_name')}, q AS (SELECT p_partkey AS doc_id, lower(regexp_replace(coalesce(p_type, ''), '[^A-Za-z]', '', 'g')) AS p FROM part),
w AS (SELECT doc_id, 1 AS len, ch AS world, p FROM sym WHERE pos = 0 UNION ALL SELECT w.doc_id, len + 1, world || ch, w.p * s.p FROM w JOIN sym s ON s.doc_id = w.doc_id AND s.pos = w.len),
d AS (SELECT w.doc_id, min(levenshtein(world, q.p))::INT AS closest, sum(w.p * levenshtein(world, q.p)) AS eed FROM w JOIN src ON src.doc_id = w.doc_id AND len = length(base) JOIN q ON q.doc_id = w.doc_id GROUP BY w.doc_id)
SELECT doc_id, closest, round(eed, 6) AS eed, closest <= 12 AS kept FROM d""")
def e_separation(spark, sf_dir):
    """Both semantics on each uncertain part name against its type: the expected distance, the closest world's, and whether
    k = 12, tau = 0 keeps it."""
    lower = ALPHABETS["lower26"]
    rows = load(spark, sf_dir, "part").select("p_partkey", "p_name", F.lower(F.regexp_replace(F.coalesce("p_type", F.lit("")), "[^A-Za-z]", "")).alias("p"))
    u = model.inject(model.certain(rows, lower, key="p_partkey", text="p_name"), lower).where("n > 0")
    target = rows.select(F.col("p_partkey").cast("long").alias("doc_id"), F.col("p").alias("target"))
    d = F.levenshtein("world", "target")
    both = model.to_string_level(u, max_worlds=1 << 16).join(target, "doc_id").groupBy("doc_id").agg(F.min(d).alias("closest"), F.sum(F.col("p") * d).alias("eed"))
    return both.select("doc_id", "closest", F.round("eed", 6).alias("eed"), (F.col("closest") <= 12).alias("kept"))


@query("e_distribution", f"""{_E_SQL}, best AS (SELECT doc_id, start FROM e WHERE eed <= 4 AND len = 12)
SELECT w.doc_id, w.start::INT AS start, levenshtein(world, (SELECT p FROM pat))::INT AS d, round(sum(w.p), 9) AS prob FROM w JOIN best b ON b.doc_id = w.doc_id AND b.start = w.start WHERE len = 12 GROUP BY ALL""")
def e_distribution(spark, sf_dir):
    """Distribution of the distance of the windows that the expected distance selects, world by world."""
    [x] = patterns(spark, sf_dir, _E_CUT)
    m = len(x.p)
    best = e_eed(spark, sf_dir).select("doc_id", "start")
    rows = uncertain(spark, sf_dir).join(best, "doc_id")
    inside = F.transform(F.filter("overlay", lambda o: (o["pos"] >= F.col("start")) & (o["pos"] < F.col("start") + m)), lambda o: F.struct((o["pos"] - F.col("start")).alias("pos"), o["alts"].alias("alts")))
    wins = rows.select("doc_id", "start", F.substring(F.col("base"), F.col("start") + 1, F.lit(m)).alias("b"), inside.alias("o"))
    worlds = wins.lateralJoin(sqlfn.PossibleWorlds(F.col("b").outer(), F.col("o").outer()))
    return worlds.groupBy("doc_id", "start", F.levenshtein("world", F.lit(x.p)).alias("d")).agg(F.sum("p").alias("s")).select("doc_id", "start", "d", F.round("s", 9).alias("prob"))


@query("e_min_threshold", _E_SQL + " SELECT round(min(eed), 6) AS least, round(max(eed), 6) AS threshold FROM e WHERE within > pow(0.5, 12) AND len = 12")
def e_min_threshold(spark, sf_dir):
    """Expected-distance threshold that keeps every (k, tau) match of the pattern's length."""
    rows = expected.eed_scan(bench_index(spark, sf_dir), patterns(spark, sf_dir, _E_CUT), 1e9, lens="same").where(F.col("within") > 2.0**-12)
    return rows.agg(F.round(F.min("eed"), 6).alias("least"), F.round(F.max("eed"), 6).alias("threshold"))


# --- compared configurations -----------------------------------------------------------------------------------

CONFIGS: dict[str, dict] = {
    "b1_base": {"signatures": False, "bounds": (), "exact": "worlds"},
    "b2_cdf": {"signatures": False, "bounds": ("cdf",), "exact": "worlds"},
    "b3_pert": {"signatures": False, "bounds": ("pert",), "exact": "worlds"},
    "b4_signatures": {"signatures": True, "bounds": (), "exact": "worlds"},
    "b5_signatures_cdf": {"signatures": True, "bounds": ("cdf",), "exact": "worlds"},
    "b6_signatures_pert": {"signatures": True, "bounds": ("pert",), "exact": "worlds"},
    "b7_all": {"signatures": True, "bounds": ("closest", "cdf"), "exact": "states"},
}
_B_SQL = document_sql(_DOC_CUTS) + " SELECT query_id, doc_id, start, len FROM hit"

for _name, _options in CONFIGS.items():
    query(_name, _B_SQL)(lambda spark, sf_dir, o=_options: keys(kt_match(documents_index(spark, sf_dir), patterns(spark, sf_dir, _DOC_CUTS), **o)))


@query("b8_eed", _E_SQL + " SELECT doc_id, start, len FROM e WHERE eed <= 4")
def b8_eed(spark, sf_dir):
    return e_match(spark, sf_dir).select("doc_id", "start", "len")


@query("b9_mode", _SCAN_SQL + " SELECT query_id, doc_id, start, len FROM hit")
def b9_mode(spark, sf_dir):
    """Search of the likeliest letters alone, which ignores the uncertainty."""
    modes = uncertain(spark, sf_dir).select("doc_id", "base")
    return keys(kt_match(index.build(model.inject(modes, DNA, theta=0.0), DNA), patterns(spark, sf_dir)))


@query("b_agree", _B_SQL.replace("SELECT query_id, doc_id, start, len FROM hit", "SELECT m AS method, (SELECT count(*) FROM hit)::BIGINT AS n, 0::BIGINT AS differ FROM (VALUES " + ", ".join(f"('{c}')" for c in CONFIGS) + ") t(m)"))
def b_agree(spark, sf_dir):
    """Matches of each configuration, and those that it and the default one don't share."""
    ix, own = documents_index(spark, sf_dir), patterns(spark, sf_dir, _DOC_CUTS)
    names = [*CONFIGS]
    found = kt_match_all(ix, [(own, CONFIGS[name]) for name in names])
    # one pass finds the matches of all; those of a window lie in one task and are counted there
    by = found.groupBy(*KEYS).agg(*(F.count(F.when(F.col("search") == i, 1)).alias(f"n{i}") for i in range(len(names))))
    first = F.col(f"n{names.index('b7_all')}")
    sums = [(F.coalesce(F.sum(f"n{i}"), F.lit(0)), F.coalesce(F.sum(F.abs(F.col(f"n{i}") - first)), F.lit(0))) for i in range(len(names))]
    all_ = by.agg(F.array(*(F.struct(F.lit(name).alias("method"), n.alias("n"), differ.alias("differ")) for name, (n, differ) in zip(names, sums, strict=True))).alias("x"))
    return all_.select(F.explode("x").alias("x")).select("x.*")
