"""Registered queries of streams run to the end of what there is, and of the functions for SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import udfs
from ..sources.store import workspace
from ..streaming import stream
from . import sql
from .graphs import BE, BS, FIXED, db, sql_shape

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def key(name: str, oracle: str):
    def add(f):
        QUERIES[name] = f
        ORACLES[name] = oracle
        return f

    return add


def _events(s: SparkSession, d: str) -> DataFrame:
    """All events of the tables as a stream, at their wall-clock times."""
    plain = s.read.parquet(f"{d}/events.parquet").schema
    return s.readStream.schema(plain).parquet(f"{d}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def _landed(s: SparkSession, frame: DataFrame) -> DataFrame:
    return stream.land(frame, f"{workspace(s)}/stream-{uuid.uuid4().hex}")


# Windows of a day that the watermark, an hour behind the last event, has passed.
_CLOSED = "ev AS (SELECT user_id, event_id, event_type, value, CAST(ts AS TIMESTAMP) AS ts FROM events WHERE ts IS NOT NULL), mark AS (SELECT max(ts) - INTERVAL 1 HOUR AS m FROM ev)"


@key("stream_windows", f"""WITH {_CLOSED} SELECT user_id, epoch_us(date_trunc('day', ts)) AS start_us, count(*) AS n_events, sum(CAST(event_id AS HUGEINT))::BIGINT AS ids FROM ev
    GROUP BY user_id, date_trunc('day', ts) HAVING date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT m FROM mark)""")
def stream_windows(s: SparkSession, d: str) -> DataFrame:
    ids = F.aggregate("events", F.lit(0).cast("long"), lambda t, e: t + e["event_id"])
    return _landed(s, stream.graphs(_events(s, d))).select("user_id", F.unix_micros("start").alias("start_us"), F.size("events").cast("long").alias("n_events"), ids.alias("ids"))


_SESSIONS = f"""WITH {_CLOSED}, o AS (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM ev),
    c AS (SELECT *, sum(CASE WHEN before IS NULL OR ts - before > INTERVAL 10 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS part FROM o),
    n AS (SELECT *, hour(ts) AS h, lead(hour(ts)) OVER (PARTITION BY user_id, part ORDER BY ts, event_id) AS h2 FROM c),
    g AS (SELECT user_id, part, count(*) AS n_events, epoch_us(min(ts)) AS first_us, epoch_us(max(ts)) AS last_us, max(ts) AS stop,
      count(DISTINCT CASE WHEN h <> h2 THEN least(h, h2) * 100 + greatest(h, h2) END) AS n_edges FROM n GROUP BY user_id, part)
    SELECT user_id, n_events, first_us, last_us, n_edges FROM g WHERE stop + INTERVAL 10 HOUR < (SELECT m FROM mark)"""


@key("stream_sessions", _SESSIONS)
def stream_sessions(s: SparkSession, d: str) -> DataFrame:
    return _landed(s, stream.stateful_graphs(_events(s, d), 600)).select("user_id", "n_events", "first_us", "last_us", F.size("edges").cast("long").alias("n_edges"))


def _texts(s: SparkSession, d: str) -> str:
    """A view of baskets as text: gid, es ('a-b-label,...'), ends ('a-b,...'), labels."""
    udfs.register(s)
    view = f"sd_texts_{abs(hash(d))}"
    rows = db(s, d).edges.groupBy("gid").agg(F.array_sort(F.collect_list(F.struct("src", "dst", "elabel"))).alias("e"))
    rows.select(
        "gid",
        F.array_join(F.transform("e", lambda x: F.concat_ws("-", x["src"], x["dst"], x["elabel"])), ",").alias("es"),
        F.array_join(F.transform("e", lambda x: F.concat_ws("-", x["src"], x["dst"])), ",").alias("ends"),
        F.transform("e", lambda x: x["elabel"]).alias("labels"),
    ).createOrReplaceTempView(view)
    return view


@key("sql_mutation", BE + ", p AS (SELECT gid, list(elabel ORDER BY src, dst, elabel) AS x FROM e GROUP BY gid) SELECT gid, CAST(len(list_filter(range(1, len(x) + 1), lambda i: x[i] <> x[len(x) + 1 - i])) AS DOUBLE) AS d FROM p")
def sql_mutation(s: SparkSession, d: str) -> DataFrame:
    return s.sql(f"SELECT gid, sd_mutation(labels, reverse(labels)) AS d FROM {_texts(s, d)}")


@key("sql_fragments", BS + """SELECT gid, n_e, count(*) AS n FROM (SELECT gid, 1 AS n_e FROM e UNION ALL
    SELECT x.gid, 2 FROM e x JOIN e y ON x.gid = y.gid AND (x.src, x.dst) < (y.src, y.dst) AND (x.src = y.src OR x.dst = y.dst OR x.src = y.dst OR x.dst = y.src)) GROUP BY gid, n_e""")
def sql_fragments(s: SparkSession, d: str) -> DataFrame:
    return s.sql(f"SELECT gid, size(split(f.eset, ',')) AS n_e, count(*) AS n FROM {_texts(s, d)}, LATERAL sd_fragments(ends, 2) AS f GROUP BY 1, 2")


@key("sql_superpositions", BS + f"SELECT gid, distance AS cost FROM ({sql.least_distance(*sql_shape('r4y'))}) WHERE distance <= 1")
def sql_superpositions(s: SparkSession, d: str) -> DataFrame:
    asked = ",".join(f"{a}-{b}-{x}" for a, b, x in FIXED["r4y"])
    return s.sql(f"SELECT gid, f.cost FROM {_texts(s, d)}, LATERAL sd_superpositions('{asked}', es, 1.0D) AS f")
