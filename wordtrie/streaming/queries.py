"""Streams drained over the given tables, with the same in SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import core
from ..params import SMALL as P
from ..plans import trie
from ..queries import STEPS, query, steps
from ..sources.tables import embeddings
from . import streams as X


def _time(column: str):
    return F.date_format(column, "yyyy-MM-dd HH:mm:ss")


def _sql(column: str) -> str:
    return f"strftime({column}, '%Y-%m-%d %H:%M:%S')"


@query("stream_tumbling", f"SELECT {_sql('time_bucket(INTERVAL 1 DAY, ts)')} AS start, event_type, count(*) AS n, round(sum(value), 6) + 0.0 AS total FROM events GROUP BY 1, 2")
def _(spark, d):
    return X.drained(X.tumbling(X.events(spark, d)), "complete").select(_time("start").alias("start"), "event_type", "n", (F.round("total", 6) + 0.0).alias("total"))


@query("stream_sliding", f"SELECT {_sql('s')} AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 12 HOUR * k AS s FROM events, range(2) g(k)) GROUP BY 1")
def _(spark, d):
    return X.drained(X.sliding(X.events(spark, d)), "complete").select(_time("start").alias("start"), "n")


@query("stream_session", f"SELECT user_id, {_sql('min(ts)')} AS start, count(*) AS n FROM (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM events)) GROUP BY user_id, s")
def _(spark, d):
    return X.drained(X.sessions(X.events(spark, d)), "complete").select("user_id", _time("start").alias("start"), "n")


@query("stream_dedup", "SELECT DISTINCT event_id FROM events")
def _(spark, d):
    return X.drained(X.deduplicated(X.events(spark, d))).select("event_id")


EVENT_STEPS = {
    "ev": "SELECT event_type AS key, row_number() OVER (PARTITION BY event_type ORDER BY ts, event_id) AS r, value AS x FROM events",
    "ends": "SELECT key, r AS pos FROM ev WHERE r >= 64 AND (r - 64) % 16 = 0",
    "win": "SELECT ends.key, pos, ev.r - pos + 63 AS t, ev.x FROM ends JOIN ev ON ev.key = ends.key AND ev.r > pos - 64 AND ev.r <= pos",
    "mm": "SELECT key, pos, avg(x) AS mu, stddev_pop(x) AS sd FROM win GROUP BY 1, 2",
    "cc": "SELECT win.key, win.pos, i, sum((x - mu) / sd * CASE WHEN i % 2 = 0 THEN cos(2 * pi() * (1 + i // 2) * t / 64) ELSE -sin(2 * pi() * (1 + i // 2) * t / 64) END) / 8 AS v FROM win JOIN mm ON mm.key = win.key AND mm.pos = win.pos, range(8) g(i) GROUP BY 1, 2, 3",
    "gg": STEPS["gb"],
    "ss": "SELECT key, pos, i, count(gg.v) AS s FROM cc LEFT JOIN gg ON gg.v <= cc.v GROUP BY 1, 2, 3",
}


@query("stream_series_words", steps("SELECT key, pos AS \"at\", string_agg(chr(CAST(65 + s AS INTEGER)), '' ORDER BY i) AS word FROM ss GROUP BY key, pos", of=EVENT_STEPS))
def _(spark, d):
    """Words by breakpoints of the normal distribution, so that no earlier pass over the stream is needed."""
    return X.drained(X.series_words(X.events(spark, d), 64, 8, [core.gauss_breaks(8)] * 8, 16))


@query("stream_insert", steps("SELECT id, leaf FROM lf", of=STEPS | {"rk": "SELECT i, v, row_number() OVER (PARTITION BY i ORDER BY v) - 1 AS r, count(*) OVER (PARTITION BY i) AS n FROM c WHERE id % 5 <> 0"}))
def _(spark, d):
    """An index over four fifths of the series takes in the rest from a stream of files."""
    rows = embeddings(spark, d)
    start = trie.build(rows.filter("series_id % 5 <> 0"), P)
    path = trie.scratch(spark)
    rows.filter("series_id % 5 = 0").repartition(2).write.parquet(path)
    stream = spark.readStream.schema("series_id bigint, values array<double>").option("maxFilesPerTrigger", 1).parquet(path)
    return X.insert_stream(start, stream).series.select(F.col("series_id").alias("id"), "leaf")


