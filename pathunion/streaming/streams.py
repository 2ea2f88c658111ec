"""The streaming surface over `events` and edge streams; every query drains what is there and returns its result.

Event time is cast to TIMESTAMP, as watermarks don't take TIMESTAMP_NTZ. Results go to the shared folder, a folder for
each batch that a replay of the batch writes over, so a stream that restarts from its checkpoint doubles nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pathunion.automata.fa import Fa, minimal_dfa
from pathunion.functions.nodes import KINDS, UNIT
from pathunion.lang.parser import parse_path
from pathunion.measures.oracle import answers_sql, edges_cte
from pathunion.operators.relational import append
from pathunion.sources.catalog import EdgeCatalog
from pathunion.sources.staging import new_path
from pathunion.sources.tables import read_table
from pathunion.workloads.suite import named

QUERIES, SQL = {}, {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return keep


def event_stream(s: SparkSession, d: str, path: str | None = None, files: int = 1000) -> DataFrame:
    schema = read_table(s, d, "events").schema
    reader = s.readStream.schema(schema).option("maxFilesPerTrigger", files)
    reader = reader if path else reader.option("pathGlobFilter", "events.parquet")  # a stream's source is a folder
    return reader.parquet(path or d).withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "append", keys: list[str] | None = None) -> DataFrame:
    """All rows a stream gives until its input ends; in update and complete mode the last row of each key."""
    s = stream.sparkSession
    out, at = new_path(s, "stream"), new_path(s, "stream-state")

    def keep(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={i}" if mode != "complete" else f"{out}/batch={i % 2}")
        last.append(i)

    last: list[int] = []

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", at).foreachBatch(keep).trigger(availableNow=True).start()
    q.awaitTermination()
    if not last:
        return s.createDataFrame([], stream.schema)
    if mode == "complete":  # a batch is the whole result: two folders take turns
        return s.read.schema(stream.schema).parquet(f"{out}/batch={last[-1] % 2}")
    got = s.read.schema(T.StructType([*stream.schema.fields, T.StructField("batch", T.LongType())])).parquet(out)
    if mode == "update":
        rest = [c for c in stream.columns if c not in keys]
        return got.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("_r")).select(*keys, "_r.*")
    return got.drop("batch")


def tumbling(df: DataFrame, width: str) -> DataFrame:
    w = df.withWatermark("ts", "1 hour").groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(df: DataFrame, width: str, step: str) -> DataFrame:
    w = df.withWatermark("ts", "1 hour").groupBy(F.window("ts", width, step)).agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").alias("start"), "n")


def session(df: DataFrame, gap: str) -> DataFrame:
    w = df.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("session_window.start").alias("start"), "n")


def dedup(df: DataFrame) -> DataFrame:
    return df.withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])


def _ntz(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: F.col(c).cast("timestamp_ntz") for c in cols})


@query("SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def st_tumbling(s, d):
    return _ntz(drained(tumbling(event_stream(s, d), "1 day"), "update", ["start", "event_type"]), "start")


@query("SELECT start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - i * INTERVAL 6 HOUR FOR i IN range(4)]) AS start FROM events) GROUP BY start")
def st_sliding(s, d):
    return _ntz(drained(sliding(event_stream(s, d), "1 day", "6 hours"), "update", ["start"]), "start")


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
 k AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM g)
 SELECT user_id, min(ts) AS start, count(*) AS n FROM k GROUP BY user_id, g""")  # fmt: skip
def st_session(s, d):
    return _ntz(drained(session(event_stream(s, d), "2 hours"), "complete"), "start")


@query("SELECT event_id, user_id FROM events")
def st_dedup(s, d):
    path = new_path(s, "twice")
    e = read_table(s, d, "events")
    e.unionAll(e).write.parquet(path)
    return drained(dedup(event_stream(s, d, path)).select("event_id", "user_id"))


@query("SELECT e.event_id, s.total FROM events e JOIN (SELECT event_type, count(*) AS total FROM events GROUP BY 1) s USING (event_type)")
def st_static_join(s, d):
    static = read_table(s, d, "events").groupBy("event_type").agg(F.count("*").alias("total"))
    return drained(event_stream(s, d).join(static, "event_type").select("event_id", "total"))


@query("SELECT v.event_id AS seen, p.event_id AS bought FROM events v JOIN events p ON v.user_id = p.user_id AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR WHERE v.event_type = 'view' AND p.event_type = 'purchase'")
def st_interval_join(s, d):
    v = event_stream(s, d).where("event_type = 'view'").withWatermark("ts", "1 hour").select(F.col("user_id").alias("u"), F.col("ts").alias("t1"), F.col("event_id").alias("seen"))
    p = event_stream(s, d).where("event_type = 'purchase'").withWatermark("ts", "1 hour").select("user_id", F.col("ts").alias("t2"), F.col("event_id").alias("bought"))
    return drained(v.join(p, F.expr("u = user_id AND t2 >= t1 AND t2 <= t1 + INTERVAL 1 HOUR")).select("seen", "bought"))


def match(df: DataFrame, dfa: Fa) -> DataFrame:
    """(user_id, event_id) where some run of a user's events ending here is accepted; state: the live automaton states.

    Events of a batch are taken in event order; rows later than the watermark are dropped. A row that comes in a later
    batch than its successors but within the watermark moves the automaton in the order of arrival: batches must not
    be finer than the disorder of the source where its exact order matters. A user silent for 30 days is forgotten.
    """
    move = {(a, x): b for a, x, b in dfa.moves}

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        live = set(state.get[0]) if state.exists else set()
        pdf = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        hits = []
        for e, x in zip(pdf["event_id"], pdf["event_type"], strict=True):
            live = {move[q, x] for q in live | {dfa.start} if (q, x) in move}
            if live & dfa.accept:
                hits.append(e)
        state.update((sorted(live),))
        state.setTimeoutTimestamp(max(int(pdf["ts"].max().timestamp() * 1000), state.getCurrentWatermarkMs()) + 30 * 24 * 3600 * 1000)
        yield pd.DataFrame({"user_id": [key[0]] * len(hits), "event_id": hits}).astype("int64")

    return df.withWatermark("ts", "1 hour").select("user_id", "ts", "event_id", "event_type").groupBy("user_id").applyInPandasWithState(step, "user_id long, event_id long", "live array<int>", "append", "EventTimeTimeout")


@query(f"SELECT DISTINCT src - {KINDS['user'] * UNIT} AS user_id, dst - {KINDS['event'] * UNIT} AS event_id FROM ({answers_sql(named('w7'))}) a")
def st_rpq(s, d):
    return drained(match(event_stream(s, d), minimal_dfa(parse_path("signup/(view|click)*/purchase"))))


@query()
def st_late(s, d):
    """Files in the wrong order: what is older than the watermark is dropped and counted."""
    path = new_path(s, "late")
    e = read_table(s, d, "events")
    for k, cond in enumerate(("day(ts) > 20", "day(ts) between 10 and 20", "day(ts) < 10")):
        e.where(cond).coalesce(1).write.mode("append").parquet(path)
    out, at = new_path(s, "late-out"), new_path(s, "late-state")
    agg = event_stream(s, d, path, 1).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")
    q = agg.writeStream.outputMode("append").option("checkpointLocation", at).format("parquet").option("path", out).trigger(availableNow=True).start()
    q.awaitTermination()
    dropped = sum(int(op.numRowsDroppedByWatermark) for p in q.recentProgress for op in p.stateOperators)
    rows = sum(int(p.numInputRows) for p in q.recentProgress)
    return s.createDataFrame([(rows, dropped)], "rows_read long, rows_dropped long")


def incremental(s: SparkSession, stream: DataFrame, first: str, second: str) -> DataFrame:
    """Answers of first/second over an edge stream: a new edge meets old and new edges on its other side."""
    base, at, answers = new_path(s, "inc-edges"), new_path(s, "inc-state"), new_path(s, "inc-answers")
    schema = "label string, src long, dst long"
    s.createDataFrame([], schema).write.parquet(f"{base}/batch=-1")
    s.createDataFrame([], "src long, dst long").write.parquet(f"{answers}/batch=-1")
    earlier = lambda path, fields, i: s.read.schema(f"{fields}, batch long").parquet(path).where(F.col("batch") < i).drop("batch")

    def step(batch: DataFrame, i: int) -> None:
        """Reads what batches before i left and writes over its own folders, so a replay changes nothing."""
        new = batch.select("label", "src", "dst").distinct()
        old = earlier(base, schema, i)
        every = old.unionByName(new)
        a = append(new.where(F.col("label") == first), every.where(F.col("label") == second))
        b = append(old.where(F.col("label") == first), new.where(F.col("label") == second))
        known = earlier(answers, "src long, dst long", i)
        a.unionByName(b).distinct().join(known, ["src", "dst"], "left_anti").write.mode("overwrite").parquet(f"{answers}/batch={i}")
        new.write.mode("overwrite").parquet(f"{base}/batch={i}")

    stream.writeStream.option("checkpointLocation", at).foreachBatch(step).trigger(availableNow=True).start().awaitTermination()
    return s.read.schema("src long, dst long, batch long").parquet(answers).drop("batch")


@query(f"WITH {edges_cte({'placed', 'contains'})} SELECT DISTINCT a.src, b.dst FROM e a JOIN e b ON a.dst = b.src WHERE a.label = 'placed' AND b.label = 'contains'")
def st_incremental_rpq(s, d):
    path = new_path(s, "inc-in")
    e = EdgeCatalog.of(s, d).edges(["placed", "contains"]).select("label", "src", "dst")
    for k in range(3):
        e.where(F.pmod(F.xxhash64("src", "dst"), F.lit(3)) == k).coalesce(1).write.mode("append").parquet(path)
    stream = s.readStream.schema("label string, src long, dst long").option("maxFilesPerTrigger", 1).parquet(path)
    return incremental(s, stream, "placed", "contains")


def streaming_queries() -> tuple[dict, dict]:
    return dict(QUERIES), dict(SQL)
