"""Queries over the event stream, drained into tables, beside their batch form."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.alphabet import ALPHABETS
from ..operators import model
from ..sources.io import fresh_path, load
from ..streaming import signals
from ..streaming.indexing import append_stream
from .matching import kt_match
from .method_queries import MATCH_SQL, keys, patterns
from .registry import query

MOTIF, K, TAU = "VCEP", 1, 0.25

_SYM = """e AS (SELECT user_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos, upper(substr(event_type, 1, 1)) AS ch, ((event_id * 7919 + 17) % 1000003) AS x FROM events),
f AS (SELECT user_id, event_id, pos, ch, ((x * x) % 1000003) * x % 1000003 AS z FROM e),
sym AS (SELECT user_id, event_id, pos, ch, CASE WHEN z % 100 >= 16 THEN 1.0 WHEN (z // 100 // 4) % 2 = 0 THEN 0.5 ELSE 0.75 END::DOUBLE AS p FROM f
  UNION ALL SELECT user_id, event_id, pos, substr('CEPSV', (strpos('CEPSV', ch) + (z // 100) % 4) % 5 + 1, 1), CASE WHEN (z // 100 // 4) % 2 = 0 THEN 0.5 ELSE 0.25 END::DOUBLE FROM f WHERE z % 100 < 16)"""
_MOTIF_SQL = f"""WITH RECURSIVE {_SYM}, w AS (SELECT user_id, event_id, pos, 1 AS len, ch AS world, p FROM sym UNION ALL SELECT w.user_id, w.event_id, s.pos, len + 1, s.ch || world, w.p * s.p FROM w JOIN sym s ON s.user_id = w.user_id AND s.pos = w.pos - 1 WHERE len < {len(MOTIF) + K})
SELECT user_id, event_id, len::INT AS len, round(sum(p), 9) AS prob FROM w WHERE len >= {len(MOTIF) - K} AND levenshtein(world, '{MOTIF}') <= {K} GROUP BY ALL HAVING sum(p) > {TAU}"""


@query("w_motif", _MOTIF_SQL)
def w_motif(spark, sf_dir):
    return signals.motif_batch(load(spark, sf_dir, "events"), MOTIF, K, TAU).withColumn("prob", F.round("prob", 9))


@query("t_motif", _MOTIF_SQL)
def t_motif(spark, sf_dir):
    return signals.drain(signals.motif_stream(signals.source(spark, sf_dir), MOTIF, K, TAU)).withColumn("prob", F.round("prob", 9))


@query("t_source", "SELECT event_id, user_id, event_type FROM events")
def t_source(spark, sf_dir):
    return signals.drain(signals.source(spark, sf_dir).select("event_id", "user_id", "event_type"))


def _windowed(spark, sf_dir, window, *by):
    rows = signals.source(spark, sf_dir).withWatermark("ts", "1 day").groupBy(window, *by).agg(F.count(F.lit(1)).alias("n"))
    return signals.drain(rows.select(F.col(rows.columns[0]).start.alias("start"), *by, "n"))


_CLOSED = "(SELECT max(ts) - INTERVAL 1 DAY FROM events)"


@query("t_tumbling", f"SELECT start, event_type, count(*)::BIGINT AS n FROM (SELECT time_bucket(INTERVAL 1 DAY, ts)::TIMESTAMP AS start, event_type FROM events) WHERE start + INTERVAL 1 DAY <= {_CLOSED} GROUP BY start, event_type")
def t_tumbling(spark, sf_dir):
    return _windowed(spark, sf_dir, F.window("ts", "1 day"), "event_type")


@query("t_sliding", f"SELECT start, count(*)::BIGINT AS n FROM (SELECT (time_bucket(INTERVAL 6 HOUR, ts) - to_hours(6 * i))::TIMESTAMP AS start FROM events, range(4) t(i)) WHERE start + INTERVAL 1 DAY <= {_CLOSED} GROUP BY start")
def t_sliding(spark, sf_dir):
    return _windowed(spark, sf_dir, F.window("ts", "1 day", "6 hours"))


@query("t_session", f"""WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 12 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g)
SELECT min(ts)::TIMESTAMP AS start, user_id, count(*)::BIGINT AS n FROM s GROUP BY user_id, s HAVING max(ts) + INTERVAL 12 HOUR <= {_CLOSED}""")
def t_session(spark, sf_dir):
    return _windowed(spark, sf_dir, F.session_window("ts", "12 hours"), "user_id")


@query("t_dedup", "SELECT DISTINCT event_id, event_type FROM events")
def t_dedup(spark, sf_dir):
    """Every event twice in the stream, once in the result."""
    twice = signals.source(spark, sf_dir).withColumn("again", F.explode(F.array(F.lit(0), F.lit(1))))
    return signals.drain(twice.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"))


_MOVED = "event_id % 50 = 0"


@query("t_late", f"""WITH on_time AS (SELECT max(ts) - INTERVAL 1 HOUR AS mark FROM events WHERE NOT ({_MOVED}) AND event_id % 2 = 0), e AS (SELECT {_MOVED} AND ts <= mark AS late FROM events, on_time)
SELECT count(*) FILTER (WHERE NOT late)::BIGINT AS n, count(*) FILTER (WHERE late)::BIGINT AS late FROM e""")
def t_late(spark, sf_dir):
    """Every fiftieth event comes after all others, in a third batch: those behind the watermark that the first one left are
    dropped (a batch judges lateness by the mark that the one before it ran under), the rest stay."""
    rows = signals.events(spark, sf_dir)
    stream = signals.arriving(rows, F.expr(f"CASE WHEN {_MOVED} THEN 2L ELSE event_id % 2 END"), 3)
    kept = signals.drain(stream.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))
    return kept.agg(F.count(F.lit(1)).alias("n")).crossJoin(rows.agg(F.count(F.lit(1)).alias("a"))).select("n", (F.col("a") - F.col("n")).alias("late"))  # one row each


@query("t_reorder", _MOTIF_SQL.replace("SELECT user_id, event_id, len::INT", "SELECT w.user_id, w.event_id, len::INT").replace("FROM w WHERE", "FROM w JOIN events e ON e.event_id = w.event_id WHERE epoch_ms(e.ts) < (SELECT max(epoch_ms(ts)) FROM events) - 12 * 3600000 AND"))
def t_reorder(spark, sf_dir):
    """The motif over events that arrive up to six hours late, in four batches: put in order within a watermark of twelve."""
    arrival = F.unix_millis("ts") + F.pmod(F.col("event_id") * 7919, F.lit(6 * 3600)) * 1000
    stream = signals.arriving(signals.events(spark, sf_dir), arrival)
    return signals.drain(signals.motif_reordered(stream, MOTIF, K, TAU, "12 hours")).withColumn("prob", F.round("prob", 9))


@query("t_append", MATCH_SQL)
def t_append(spark, sf_dir):
    """Search of an index that three batches of a stream have built."""
    dna = ALPHABETS["dna4"]
    rows = load(spark, sf_dir, "benchmark").select("item_id", "text")
    prepare = lambda batch: model.inject(model.certain(batch, dna, key="item_id"), dna)
    ix = append_stream(signals.arriving(rows, F.col("item_id"), 3), prepare, dna, fresh_path(spark, "growing-index"), q=4)
    return keys(kt_match(ix, patterns(spark, sf_dir)))


@query("t_join_static", "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def t_join_static(spark, sf_dir):
    c = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return signals.drain(signals.source(spark, sf_dir).join(c, "user_id").select("event_id", "c_mktsegment"))


@query("t_join_interval", "SELECT a.event_id AS error_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 6 HOUR")
def t_join_interval(spark, sf_dir):
    s = signals.source(spark, sf_dir)
    a = s.where("event_type = 'error'").select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("error_id")).withWatermark("t1", "1 day")
    b = s.where("event_type = 'purchase'").select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("purchase_id")).withWatermark("t2", "1 day")
    return signals.drain(a.join(b, F.expr("u1 = u2 AND t2 BETWEEN t1 AND t1 + INTERVAL 6 HOURS")).select("error_id", "purchase_id"))
