"""Relational operators around the methods, and the SQL surface, each on a whole given table."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import sqlfn
from ..operators import model
from ..oracles import fragments as sql
from ..sources.io import fasta, fresh_path, load, text_lines

from .registry import query


@query("o_scan", "SELECT doc_id, lang, length(text)::INT AS chars FROM documents")
def o_scan(spark, sf_dir):
    return load(spark, sf_dir, "documents").select("doc_id", "lang", F.length("text").alias("chars"))


@query("o_text_src", "SELECT c_custkey::VARCHAR AS name, c_name AS sequence FROM customer")
def o_text_src(spark, sf_dir):
    """Names written as headed records and read back by the record source."""
    path = fresh_path(spark, "records")
    load(spark, sf_dir, "customer").select(F.concat(F.lit(">"), F.col("c_custkey").cast("string"), F.lit("\n"), F.col("c_name")).alias("value")).write.text(path)
    return fasta(spark, path)


@query("o_csv_src", "SELECT n_nationkey::INT AS n_nationkey, n_name FROM nation")
def o_csv_src(spark, sf_dir):
    path = fresh_path(spark, "csv")
    load(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("int").alias("n_nationkey"), "n_name").write.option("header", True).csv(path)
    return spark.read.schema("n_nationkey int, n_name string").option("header", True).csv(path)


@query("o_json_src", "SELECT event_id, props FROM events")
def o_json_src(spark, sf_dir):
    path = fresh_path(spark, "json")
    load(spark, sf_dir, "events").select("event_id", "props").write.json(path)
    return spark.read.schema("event_id long, props string").json(path)


@query("o_lines_src", "SELECT r_name AS line FROM region")
def o_lines_src(spark, sf_dir):
    path = fresh_path(spark, "lines")
    load(spark, sf_dir, "region").select(F.col("r_name").alias("value")).write.text(path)
    return text_lines(spark, path)


@query("o_sink", "SELECT event_type, count(*)::BIGINT AS n FROM events GROUP BY event_type")
def o_sink(spark, sf_dir):
    path = fresh_path(spark, "by-type")
    load(spark, sf_dir, "events").repartition("event_type").write.partitionBy("event_type").parquet(path)
    return spark.read.parquet(path).groupBy(F.col("event_type")).agg(F.count(F.lit(1)).alias("n"))


@query("o_filter", "SELECT p_partkey, p_name FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#21') OR starts_with(p_type, 'ECONOMY') AND p_name IS NOT NULL OR regexp_matches(p_name, '^[a-c].*e')")
def o_filter(spark, sf_dir):
    c = F.col
    return load(spark, sf_dir, "part").where((c("p_size").between(5, 20) & c("p_brand").isin("Brand#11", "Brand#12", "Brand#21")) | (c("p_type").startswith("ECONOMY") & c("p_name").isNotNull()) | c("p_name").rlike("^[a-c].*e")).select("p_partkey", "p_name")


@query("o_join_broadcast", "SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def o_join_broadcast(spark, sf_dir):
    n = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return load(spark, sf_dir, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name", "r_name")


@query("o_join_merge", "SELECT o_orderkey, count(*)::BIGINT AS lines, round(sum(l_quantity), 2) AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def o_join_merge(spark, sf_dir):
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity")
    return load(spark, sf_dir, "orders").select("o_orderkey").join(lines.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("lines"), F.round(F.sum("l_quantity"), 2).alias("qty"))


@query("o_join_hash", "SELECT s_suppkey, count(*)::BIGINT AS lines FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_suppkey")
def o_join_hash(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").select("l_suppkey").join(load(spark, sf_dir, "supplier").select("s_suppkey").hint("shuffle_hash"), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_suppkey").agg(F.count(F.lit(1)).alias("lines"))


@query("o_join_outer", "SELECT d.doc_id AS doc_id, l.doc_id AS label_id, toxic FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
def o_join_outer(spark, sf_dir):
    d, t = load(spark, sf_dir, "documents").select("doc_id"), load(spark, sf_dir, "labels").select(F.col("doc_id").alias("label_id"), "toxic")
    return d.join(t, F.col("doc_id") == F.col("label_id"), "full")


@query("o_semi", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def o_semi(spark, sf_dir):
    return load(spark, sf_dir, "documents").select("doc_id").join(load(spark, sf_dir, "labels").select("doc_id"), "doc_id", "left_semi")


@query("o_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def o_anti(spark, sf_dir):
    return load(spark, sf_dir, "documents").select("doc_id").join(load(spark, sf_dir, "labels").select("doc_id"), "doc_id", "left_anti")


@query("o_theta", "SELECT r_regionkey, n_nationkey FROM region, nation WHERE abs(length(r_name) - length(n_name)) <= 1")
def o_theta(spark, sf_dir):
    r, n = load(spark, sf_dir, "region"), load(spark, sf_dir, "nation")
    return n.join(F.broadcast(r), F.abs(F.length("r_name") - F.length("n_name")) <= 1).select("r_regionkey", "n_nationkey")


@query("o_range", "SELECT p_partkey, b FROM part, range(0, 50, 10) t(b) WHERE p_size >= b AND p_size < b + 10")
def o_range(spark, sf_dir):
    """Interval join by an equal bin key."""
    bins = spark.range(0, 50, 10).select(F.col("id").alias("b"), (F.col("id") + 10).alias("e"), F.floor(F.col("id") / 10).alias("bin"))
    p = load(spark, sf_dir, "part").select("p_partkey", "p_size", F.floor(F.col("p_size") / 10).alias("bin"))
    return p.join(F.broadcast(bins), "bin").where("p_size >= b AND p_size < e").select("p_partkey", "b")


@query("o_asof", """SELECT e.event_id, arg_max(p.event_id, (p.ts, p.event_id)) AS last_purchase FROM events e LEFT JOIN events p ON p.user_id = e.user_id AND p.event_type = 'purchase' AND (p.ts, p.event_id) < (e.ts, e.event_id) GROUP BY e.event_id""")
def o_asof(spark, sf_dir):
    """The user's last purchase before each event: one window in place of an inequality join."""
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    bought = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return load(spark, sf_dir, "events").select("event_id", F.last(bought, ignorenulls=True).over(before).alias("last_purchase"))


@query("o_cross", "SELECT n_nationkey, r_regionkey FROM nation, region")
def o_cross(spark, sf_dir):
    return load(spark, sf_dir, "nation").select("n_nationkey").crossJoin(F.broadcast(load(spark, sf_dir, "region").select("r_regionkey")))


@query("o_lateral", "SELECT n_nationkey, i::INT AS pos, substr(n_name, i + 1, 3) AS gram FROM (SELECT n_nationkey, n_name, unnest(range(length(n_name) - 2)) AS i FROM nation)")
def o_lateral(spark, sf_dir):
    n = load(spark, sf_dir, "nation")
    return n.lateralJoin(sqlfn.Grams(F.col("n_name").outer(), F.lit(3))).select("n_nationkey", "pos", "gram")


@query("o_agg", "SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc, min(l_shipdate) AS first, max(l_shipdate) AS last FROM lineitem GROUP BY ALL")
def o_agg(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), F.min("l_shipdate").alias("first"), F.max("l_shipdate").alias("last"))


@query("o_min_by", "SELECT o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest FROM orders GROUP BY o_custkey")
def o_min_by(spark, sf_dir):
    by = F.struct("o_totalprice", "o_orderkey")
    return load(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", by).alias("dearest"), F.min_by("o_orderkey", by).alias("cheapest"))


@query("o_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey)::BIGINT AS parts, count(DISTINCT l_suppkey)::BIGINT AS suppliers FROM lineitem GROUP BY l_returnflag")
def o_distinct(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@query("o_approx")
def o_approx(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_quantity", 0.5).alias("median"))


_SIZES = "p_size, p_brand, count(*)::BIGINT AS n FROM part GROUP BY"


def _grouped(how):
    def f(spark, sf_dir):
        return getattr(load(spark, sf_dir, "part"), how)("p_size", "p_brand").agg(F.count(F.lit(1)).alias("n"))

    return f


query("o_rollup", f"SELECT {_SIZES} ROLLUP (p_size, p_brand)")(_grouped("rollup"))
query("o_cube", f"SELECT {_SIZES} CUBE (p_size, p_brand)")(_grouped("cube"))


@query("o_gsets", f"SELECT {_SIZES} GROUPING SETS ((p_size), (p_brand), ())")
def o_gsets(spark, sf_dir):
    p = load(spark, sf_dir, "part")
    return p.groupingSets([["p_size"], ["p_brand"], []], "p_size", "p_brand").agg(F.count(F.lit(1)).alias("n"))


@query("o_pivot", "SELECT l_shipmode_year AS y, count(*) FILTER (WHERE l_returnflag = 'A')::BIGINT AS a, count(*) FILTER (WHERE l_returnflag = 'N')::BIGINT AS n, count(*) FILTER (WHERE l_returnflag = 'R')::BIGINT AS r FROM (SELECT year(l_shipdate)::INT AS l_shipmode_year, l_returnflag FROM lineitem) GROUP BY y")
def o_pivot(spark, sf_dir):
    rows = load(spark, sf_dir, "lineitem").select(F.year("l_shipdate").alias("y"), "l_returnflag").groupBy("y").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1)))
    return rows.select("y", *(F.coalesce(F.col(c), F.lit(0)).alias(c.lower()) for c in "ANR"))


@query("o_unpivot", "SELECT c_custkey, what, v FROM (SELECT c_custkey, unnest(['acctbal', 'nation']) AS what, unnest([c_acctbal, c_nationkey::DOUBLE]) AS v FROM customer)")
def o_unpivot(spark, sf_dir):
    rows = load(spark, sf_dir, "customer").select("c_custkey", F.col("c_acctbal").alias("acctbal"), F.col("c_nationkey").cast("double").alias("nation"))
    return rows.unpivot("c_custkey", ["acctbal", "nation"], "what", "v")


@query("o_rank", "SELECT o_orderkey, row_number() OVER w::INT AS rn, rank() OVER p::INT AS rk, dense_rank() OVER p::INT AS dr, ntile(4) OVER w::INT AS quarter FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey), p AS (PARTITION BY o_custkey ORDER BY o_orderpriority)".replace("row_number() OVER w::INT", "(row_number() OVER w)::INT").replace("rank() OVER p::INT AS rk", "(rank() OVER p)::INT AS rk").replace("dense_rank() OVER p::INT", "(dense_rank() OVER p)::INT").replace("ntile(4) OVER w::INT", "(ntile(4) OVER w)::INT"))
def o_rank(spark, sf_dir):
    w, p = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return load(spark, sf_dir, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("dr"), F.ntile(4).over(w).alias("quarter"))


@query("o_lag", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after, first_value(event_id) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def o_lag(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load(spark, sf_dir, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"), F.first("event_id").over(w).alias("first"))


@query("o_frames", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS three, (count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW))::BIGINT AS day FROM events")
def o_frames(spark, sf_dir):
    # SQL's cast rounds the seconds, halves to the even one
    e = load(spark, sf_dir, "events").withColumn("s", F.rint(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000).cast("long"))
    rows, span = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0), Window.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)
    return e.select("event_id", F.round(F.sum("value").over(rows), 4).alias("three"), F.count(F.lit(1)).over(span).alias("day"))


@query("o_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def o_topk(spark, sf_dir):
    return load(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@query("o_setops", "(SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL (SELECT n_nationkey FROM nation EXCEPT ALL SELECT DISTINCT s_nationkey FROM supplier)")
def o_setops(spark, sf_dir):
    c, s, n = load(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")), load(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k")), load(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("k"))
    return c.intersect(s).unionAll(n.exceptAll(s.distinct()))


@query("o_strings", "SELECT p_partkey, upper(p_name) AS up, reverse(p_name) AS rev, substr(p_name, 2, 4) AS mid, translate(p_name, 'aeiou', '12345') AS tr, regexp_replace(p_type, '[A-Z]+$', '') AS cut, rpad(p_brand, 12, '.') AS pad, levenshtein(p_name, p_brand)::INT AS d, p_name || '-' || p_brand AS both, ascii(p_name)::INT AS a FROM part")
def o_strings(spark, sf_dir):
    c = F.col
    return load(spark, sf_dir, "part").select("p_partkey", F.upper("p_name").alias("up"), F.reverse("p_name").alias("rev"), F.substring("p_name", 2, 4).alias("mid"), F.translate("p_name", "aeiou", "12345").alias("tr"), F.regexp_replace("p_type", "[A-Z]+$", "").alias("cut"), F.rpad("p_brand", 12, ".").alias("pad"), F.levenshtein("p_name", "p_brand").alias("d"), F.concat_ws("-", c("p_name"), c("p_brand")).alias("both"), F.ascii("p_name").alias("a"))


@query("o_math", "SELECT p_partkey, round(pow(0.5, p_size % 20), 12) AS pw, round(ln(p_size), 9) AS l, round(exp(-p_size / 10.0), 9)::DOUBLE AS e, greatest(p_size, 10)::INT AS g, least(p_size, 10)::INT AS s, (p_size << 3)::INT AS sh, bit_count(p_partkey)::INT AS b FROM part")
def o_math(spark, sf_dir):
    p = F.col("p_size")
    return load(spark, sf_dir, "part").select("p_partkey", F.round(F.pow(F.lit(0.5), F.pmod(p, F.lit(20))), 12).alias("pw"), F.round(F.ln(p), 9).alias("l"), F.round(F.exp(-p / 10.0), 9).alias("e"), F.greatest(p, F.lit(10)).alias("g"), F.least(p, F.lit(10)).alias("s"), F.shiftleft(p, 3).alias("sh"), F.bit_count("p_partkey").alias("b"))


@query("o_arrays", "SELECT vec_id, round(list_sum([x::DOUBLE * x::DOUBLE for x in embedding]), 4) AS norm2, len(list_filter(embedding, lambda x: x > 0))::INT AS positive FROM embeddings")
def o_arrays(spark, sf_dir):
    square = F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return load(spark, sf_dir, "embeddings").select("vec_id", F.round(square, 4).alias("norm2"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"))


@query("o_maps", "SELECT user_id, event_type, count(*)::BIGINT AS n FROM events GROUP BY ALL")
def o_maps(spark, sf_dir):
    """Counts by type gathered into a map for each user, and taken apart again."""
    n = load(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    maps = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return maps.select("user_id", F.explode("m").alias("event_type", "n"))


@query("o_json", "SELECT event_id, json_extract_string(props, '$.k') AS k, json_valid(props) AS good FROM events")
def o_json(spark, sf_dir):
    return load(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"), F.from_json("props", "map<string,string>").isNotNull().alias("good"))


@query("o_dates", "SELECT date_trunc('day', ts)::TIMESTAMP AS day, count(*)::BIGINT AS n, max(hour(ts))::INT AS latest FROM events GROUP BY 1")
def o_dates(spark, sf_dir):
    return load(spark, sf_dir, "events").groupBy(F.date_trunc("day", "ts").alias("day")).agg(F.count(F.lit(1)).alias("n"), F.max(F.hour("ts")).alias("latest"))


# --- functions for SQL users -----------------------------------------------------------------------------------


@query("u_udf", "WITH n AS (SELECT p_partkey, levenshtein(lower(substr(p_type, 1, 6)), substr(lower(p_name), 1, n)) AS d FROM part, range(0, 100) r(n) WHERE n <= length(p_name)) SELECT p_partkey, min(d)::INT AS d FROM n GROUP BY p_partkey")
def u_udf(spark, sf_dir):
    return load(spark, sf_dir, "part").select("p_partkey", sqlfn.prefix_distance(F.lower(F.substring("p_type", 1, 6)), F.lower("p_name")).alias("d"))


_EVENTS = "SELECT user_id, CASE event_type WHEN 'error' THEN 0.5 ELSE 0.25 END::DOUBLE AS p FROM events"


@query("u_udaf", f"SELECT user_id, round(1 - product(1 - p) - sum(p / (1 - p)) * product(1 - p), 9) AS chance FROM ({_EVENTS}) GROUP BY user_id")
def u_udaf(spark, sf_dir):
    """Chance that two or more of a user's events hold, each with its own chance: a grouped aggregate."""
    rows = load(spark, sf_dir, "events").select("user_id", F.when(F.col("event_type") == "error", 0.5).otherwise(0.25).alias("p"))
    return rows.groupBy("user_id").agg(sqlfn.at_least_two("p").alias("c")).select("user_id", F.round("c", 9).alias("chance"))


@query("u_udtf", f"""WITH RECURSIVE {sql.uncertain('lower26', 'nation', 16, 'n_nationkey', 'n_name')}, w AS (SELECT doc_id, 1 AS len, ch AS world, p FROM sym WHERE pos = 0 UNION ALL SELECT w.doc_id, len + 1, world || ch, w.p * s.p FROM w JOIN sym s ON s.doc_id = w.doc_id AND s.pos = w.len)
SELECT w.doc_id, world, p FROM w JOIN src ON src.doc_id = w.doc_id AND len = length(base)""")
def u_udtf(spark, sf_dir):
    from ..functions.alphabet import ALPHABETS

    lower = ALPHABETS["lower26"]
    u = model.inject(model.certain(load(spark, sf_dir, "nation"), lower, key="n_nationkey", text="n_name"), lower)
    return u.lateralJoin(sqlfn.PossibleWorlds(F.col("base").outer(), F.col("overlay").outer())).select("doc_id", "world", "p")


@query("u_sql", f"""WITH RECURSIVE {sql.uncertain('lower26', 'nation', 16, 'n_nationkey', 'n_name')}, w AS (SELECT doc_id, 1 AS len, ch AS world, p FROM sym WHERE pos = 0 UNION ALL SELECT w.doc_id, len + 1, world || ch, w.p * s.p FROM w JOIN sym s ON s.doc_id = w.doc_id AND s.pos = w.len)
SELECT w.doc_id, round(sum(w.p * levenshtein(world, 'united')), 9) AS mean, round(sum(CASE WHEN levenshtein(world, 'united') <= 5 THEN w.p ELSE 0 END), 9)::DOUBLE AS near FROM w JOIN src ON src.doc_id = w.doc_id AND len = length(base) GROUP BY ALL""")
def u_sql(spark, sf_dir):
    """The registered functions from SQL text."""
    from ..functions.alphabet import ALPHABETS

    lower = ALPHABETS["lower26"]
    sqlfn.register(spark)
    u = model.inject(model.certain(load(spark, sf_dir, "nation"), lower, key="n_nationkey", text="n_name"), lower)
    return spark.sql("SELECT doc_id, round(eed('lower26', 'united', base, overlay), 9) AS mean, round(kt_prob('lower26', 'united', base, overlay, 5), 9) AS near FROM {u}", u=u)


