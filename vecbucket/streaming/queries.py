"""Streams over the given tables, drained once (availableNow) so that they can be held against the batch result.

Output goes to shared scratch storage through foreachBatch; nothing is gathered on the driver. State is bounded by watermarks where
a query has event time.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from vecbucket.operators.encode import bucket_keys, encode
from vecbucket.operators.search import verify
from vecbucket.plans import duck
from vecbucket.plans.methods import compared, parts, shown
from vecbucket.plans.surroundings import scratch
from vecbucket.sources.workloads import WORKLOADS

CATALOG: dict = {}
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
EMBEDDINGS = "vec_id long, embedding array<float>, label int"


def add(name: str, sql: str | None = None):
    def take(query):
        CATALOG[name] = (query, sql)
        return query

    return take


def source(spark: SparkSession, sf_dir: str, name: str, schema: str, files: int = 1) -> DataFrame:
    """A table's folder, or single file, as a stream with an explicit schema."""
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files)
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{name}.parquet")
    folder = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory()
    return stream.parquet(f"{sf_dir}/{name}.parquet") if folder else stream.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)


def timed(df: DataFrame, late: str) -> DataFrame:
    return df.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def drain(stream: DataFrame, mode: str, label: str) -> DataFrame:
    """Run until the source is exhausted. append: all rows of all batches; complete: the last batch, which is the whole result."""
    spark, path = stream.sparkSession, scratch(stream.sparkSession, label)
    done: list[int] = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/data/batch={number}")
        done.append(number)

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).foreachBatch(write).start()
    query.awaitTermination()
    if not done:
        return spark.createDataFrame([], stream.schema)
    kept = done[-1:] if mode == "complete" else done
    return spark.read.schema(stream.schema).parquet(*[f"{path}/data/batch={n}" for n in sorted(set(kept))])


@add("stream_tumbling_counts", "SELECT user_id, date_trunc('day', ts)::TIMESTAMP AS day, count(*) AS n FROM events GROUP BY ALL")
def _(spark, sf_dir):
    events = timed(source(spark, sf_dir, "events", EVENTS), "1 day")
    out = events.groupBy("user_id", F.window("ts", "1 day")).agg(F.count("*").alias("n"))
    return drain(out, "complete", "tumbling").select("user_id", F.col("window.start").cast("timestamp_ntz").alias("day"), "n")


@add("stream_sliding_counts", "SELECT user_id, (date_trunc('day', ts) - to_days(d::INTEGER))::TIMESTAMP AS first_day, count(*) AS n FROM events, range(7) r(d) GROUP BY ALL")
def _(spark, sf_dir):
    events = timed(source(spark, sf_dir, "events", EVENTS), "1 day")
    out = events.groupBy("user_id", F.window("ts", "7 days", "1 day")).agg(F.count("*").alias("n"))
    return drain(out, "complete", "sliding").select("user_id", F.col("window.start").cast("timestamp_ntz").alias("first_day"), "n")


@add(
    "stream_session_counts",
    """WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
    s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g)
    SELECT user_id, min(ts)::TIMESTAMP AS first_ts, count(*) AS n FROM s GROUP BY user_id, session""",
)
def _(spark, sf_dir):
    events = timed(source(spark, sf_dir, "events", EVENTS), "1 day")
    out = events.groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n"))
    return drain(out, "complete", "session").select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("first_ts"), "n")


@add("stream_late_rows", "SELECT date_trunc('day', ts)::TIMESTAMP AS day, count(*) AS n FROM events WHERE ts >= TIMESTAMP '2024-01-20' AND date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 DAY GROUP BY ALL")
def _(spark, sf_dir):
    """Rows older than the watermark are dropped: a batch brings the first days after the last days were seen. The watermark for
    late rows is the one that the batch before started with, hence two batches of last days first."""
    path, events = scratch(spark, "late"), spark.read.parquet(f"{sf_dir}/events.parquet")
    last = "ts >= timestamp_ntz'2024-01-29'"
    for days in ("ts >= timestamp_ntz'2024-01-20'", last, "ts < timestamp_ntz'2024-01-05'", last):
        events.where(days).coalesce(1).write.mode("append").parquet(f"{path}/in")
    late = timed(spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(f"{path}/in"), "1 day")
    out = late.groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"))
    return drain(out, "append", "late").select(F.col("window.start").cast("timestamp_ntz").alias("day"), "n")


@add("stream_drop_repeats", "SELECT DISTINCT user_id, event_type FROM events")
def _(spark, sf_dir):
    """The first event of a user and kind within the watermark's reach, which is all of a batch; the given tables are one batch, as the SQL assumes."""
    events = timed(source(spark, sf_dir, "events", EVENTS), "2 days")
    return drain(events.dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type", "event_id"), "append", "repeats").select("user_id", "event_type")


_DOUBLE = compared("image", "double")


def first_of_bucket(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """Pairs of a bucket's first id with each later one; the state is that one id."""
    first = state.get[0] if state.exists else None
    for frame in frames:
        ids = frame["id"].sort_values().tolist()
        if first is None and ids:
            first = ids.pop(0)
        if ids:
            yield pd.DataFrame({"first_id": first, "id": ids})
    if first is not None:
        state.update((first,))


@add("stream_near_dups", f"WITH {duck.codes_cte('image', _DOUBLE)}, {duck.keys_cte(_DOUBLE)}, f AS (SELECT table_no, bucket_key, min(id) AS first_id FROM keys GROUP BY ALL) SELECT DISTINCT first_id, id FROM keys JOIN f USING (table_no, bucket_key) WHERE id <> first_id")
def _(spark, sf_dir):
    """Candidates among arriving vectors: a bucket remembers its first id and links later arrivals to it."""
    stream = source(spark, sf_dir, "embeddings", EMBEDDINGS, 1000).select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("vec"))
    keys = bucket_keys(encode(stream, _DOUBLE), _DOUBLE)
    out = keys.groupBy("table_no", "bucket_key").applyInPandasWithState(first_of_bucket, "first_id long, id long", "first_id long", "append", GroupStateTimeout.NoTimeout)
    return drain(out, "append", "neardups").distinct()


@add("stream_range_search", f"WITH {duck.search_cte('image', _DOUBLE, WORKLOADS['image'][2])} SELECT qid, id, round(dist, 4) AS dist FROM found")
def _(spark, sf_dir):
    """Query vectors arrive as a stream and probe a static index."""
    q, p = parts(spark, sf_dir, "image")
    stream = source(spark, sf_dir, "embeddings", EMBEDDINGS).where("vec_id % 10 = 0").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("vec"))
    probes = bucket_keys(encode(stream, _DOUBLE), _DOUBLE).withColumnRenamed("id", "qid")
    hits = probes.join(bucket_keys(encode(p, _DOUBLE), _DOUBLE), ["table_no", "bucket_key"]).select("qid", "id")
    return shown(verify(drain(hits, "append", "probe").distinct(), q, p, WORKLOADS["image"][2]))


@add("stream_interval_join", "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 2 HOUR")
def _(spark, sf_dir):
    a = timed(source(spark, sf_dir, "events", EVENTS), "1 hour").where("event_type = 'view'").select("user_id", F.col("event_id").alias("first_id"), F.col("ts").alias("ta"))
    b = timed(source(spark, sf_dir, "events", EVENTS), "1 hour").where("event_type = 'purchase'").select(F.col("user_id").alias("user_b"), F.col("event_id").alias("second_id"), F.col("ts").alias("tb"))
    both = a.join(b, F.expr("user_id = user_b AND tb BETWEEN ta AND ta + INTERVAL 2 HOURS"))
    return drain(both.select("first_id", "second_id"), "append", "interval")
