"""Streams replayed from the events table: each runs all available input and returns the sink as a batch table."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandwagon.catalog.base import ALL_PAIRS, Registry, bands_sql, best_sql, signature_sql
from bandwagon.functions.hashing import AffineFamily
from bandwagon.operators import assign, centroids, index
from bandwagon.sources.tables import scratch, table, written
from bandwagon.streaming import assigners

R = Registry()


def event_stream(spark: SparkSession, d: str, parts: int = 1) -> DataFrame:
    """The events as a file stream, with ts as a timestamp; in several files, split by time."""
    events = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    path = scratch(spark, "events")
    laid = events.repartitionByRange(parts, "ts").sortWithinPartitions("ts") if parts > 1 else events.coalesce(1)
    laid.write.parquet(path)
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drained(spark: SparkSession, stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs what is available into a Parquet sink (append), or through foreachBatch for other modes."""
    out = scratch(spark, "sink")
    writer = stream.writeStream.option("checkpointLocation", scratch(spark, "stream-state")).trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").outputMode("append").option("path", out).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    last = {}

    def keep(batch: DataFrame, number: int) -> None:
        last["table"] = written(batch, "complete")

    writer.foreachBatch(keep).outputMode(mode).start().awaitTermination()
    return last["table"]


def ntz(*names: str) -> list:
    return [F.col(n).cast("timestamp_ntz").alias(n) for n in names]


@R("stream_tumbling", "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _(spark, d):
    counts = event_stream(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(spark, counts.select(F.col("window.start").alias("start"), "event_type", "n"), "complete").select(*ntz("start"), "event_type", "n")


@R("stream_sliding", "SELECT date_trunc('hour', ts) - INTERVAL (hour(ts) % 6) HOUR - INTERVAL (6 * i) HOUR AS start, count(*) AS n FROM events, (SELECT unnest(range(0, 4)) AS i) GROUP BY 1")
def _(spark, d):
    counts = event_stream(spark, d).groupBy(F.window("ts", "1 day", "6 hours")).agg(F.count(F.lit(1)).alias("n"))
    return drained(spark, counts.select(F.col("window.start").alias("start"), "n"), "complete").select(*ntz("start"), "n")


@R(
    "stream_sessions",
    "WITH g AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, coalesce((ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE)::INT, 1) AS new FROM events)) SELECT user_id, min(ts) AS start, count(*) AS n FROM g GROUP BY user_id, s",
)
def _(spark, d):
    s = event_stream(spark, d).groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drained(spark, s.select("user_id", F.col("session_window.start").alias("start"), "n"), "complete").select("user_id", *ntz("start"), "n")


@R("stream_late_data")
def _(spark, d):
    """Append mode over a replay by days: windows close behind the watermark and late rows are dropped."""
    counts = event_stream(spark, d, 6).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return drained(spark, counts.select(F.col("window.start").alias("start"), "n")).select(*ntz("start"), "n")


@R("stream_dedup", "SELECT count(*) AS n, count(*) AS ids FROM events")
def _(spark, d):
    stream = event_stream(spark, d)
    twice = stream.unionByName(event_stream(spark, d)).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"])
    return drained(spark, twice.select("event_id")).agg(F.count(F.lit(1)).alias("n"), F.count_distinct("event_id").alias("ids"))


@R("stream_join_static", "SELECT user_id % 25 AS k, n_name, count(*) AS n FROM events JOIN nation ON n_nationkey = user_id % 25 GROUP BY 1, 2")
def _(spark, d):
    stream = event_stream(spark, d).withColumn("k", F.col("user_id") % 25)
    joined = stream.join(F.broadcast(table(spark, d, "nation")), F.col("k") == F.col("n_nationkey"))
    return drained(spark, joined.select("k", "n_name")).groupBy("k", "n_name").agg(F.count(F.lit(1)).alias("n"))


@R("stream_join_stream", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def _(spark, d):
    a = event_stream(spark, d).where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("ua"), F.col("ts").alias("ta")).withWatermark("ta", "40 days")
    b = event_stream(spark, d).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("ub"), F.col("ts").alias("tb")).withWatermark("tb", "40 days")
    return drained(spark, a.join(b, F.expr("ua = ub AND tb >= ta AND tb <= ta + INTERVAL 1 HOUR")).select("click", "purchase"))


def model(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """Items, modes, labels and band rows of the first half of the events."""
    events = table(spark, d, "events")
    items = written(assigners.event_items(events).select("item_id", "tokens"), "items")
    old = items.where("item_id % 2 = 0")
    modes = written(centroids.seed_distinct(old, 20), "modes")
    return items, modes, written(assign.assign_exhaustive(old, modes), "labels"), written(index.band_rows(old, AffineFamily(10), 5, 2), "rows")


#: Events as items, modes from the first distinct even ones, labels of ``who``, and band rows of all.
EVENT_SQL = f"""it AS MATERIALIZED (SELECT event_id AS item_id, ['type=' || event_type, 'k=' || floor((props->>'$.k')::INT / 10)::BIGINT, 'hour=' || hour(ts), 'value=' || floor(value / 20)::BIGINT] AS tokens FROM events),
ia AS MATERIALIZED (SELECT item_id, unnest(range(0, 4))::INTEGER AS pos, unnest(tokens) AS token FROM it),
seeds AS MATERIALIZED (SELECT (row_number() OVER (ORDER BY i) - 1)::INTEGER AS cluster_id, i AS item_id FROM (SELECT min(item_id) AS i FROM it WHERE item_id % 2 = 0 GROUP BY tokens) QUALIFY row_number() OVER (ORDER BY i) <= 20),
mode_0 AS MATERIALIZED (SELECT cluster_id, pos, token FROM seeds JOIN ia USING (item_id)),
{signature_sql(10)},
{bands_sql(2)},
label_0 AS MATERIALIZED ({best_sql(ALL_PAIRS, 'mode_0', 4)})"""
MET = "met AS MATERIALIZED (SELECT DISTINCT b.item_id, x.cluster_id FROM br b JOIN (SELECT DISTINCT band, bucket, cluster_id FROM br JOIN label_0 USING (item_id) WHERE item_id % 2 = 0) x USING (band, bucket) WHERE b.item_id % 2 = 1)"
ALONE = f"(SELECT * FROM {ALL_PAIRS} WHERE item_id % 2 = 1 AND item_id NOT IN (SELECT item_id FROM met))"


@R("stream_fixed_model", f"WITH {EVENT_SQL}, {MET} SELECT * FROM ({best_sql('met', 'mode_0', 4)}) UNION ALL SELECT * FROM ({best_sql(ALONE, 'mode_0', 4)})")
def _(spark, d):
    """Odd events arrive as a stream and are assigned by the index and modes of the even ones."""
    items, modes, labels, rows = model(spark, d)
    out = scratch(spark, "assigned")

    def each(batch: DataFrame, number: int) -> None:
        new = written(assigners.event_items(batch).where("item_id % 2 = 1").select("item_id", "tokens"), "batch")
        assigners.assign_with_model(new, rows, labels, modes, 5, 2).write.mode("append").parquet(out)

    assigners.run_available(event_stream(spark, d), each, scratch(spark, "stream-state"))
    return spark.read.parquet(out)


@R("stream_model_refresh")
def _(spark, d):
    _, modes, _, _ = model(spark, d)
    out = scratch(spark, "assigned")
    stream = assigners.event_items(event_stream(spark, d, 3))
    assigners.run_available(stream, assigners.refreshing_assigner(spark, modes, out), scratch(spark, "stream-state"))
    return spark.read.parquet(out)


KNOWN = f"WITH {EVENT_SQL} SELECT item_id, band, bucket, coalesce(list_sort(list_distinct(list(cluster_id) OVER (PARTITION BY band, bucket ORDER BY item_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING))), []) AS clusters FROM br JOIN label_0 USING (item_id)"


@R("stream_bucket_state", KNOWN)
def _(spark, d):
    """Clusters known to a band's bucket when an item arrives; state in RocksDB."""
    items = written(assigners.event_items(table(spark, d, "events")).select("item_id", "tokens"), "items")
    modes = written(centroids.seed_distinct(items.where("item_id % 2 = 0"), 20), "modes")
    labels = written(assign.assign_exhaustive(items, modes), "labels").select("item_id", "cluster_id").hint("shuffle_hash")
    key = "spark.sql.streaming.stateStore.providerClass"
    old = spark.conf.get(key, None)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        arrived = assigners.event_items(event_stream(spark, d)).select("item_id", "tokens").join(labels, "item_id")  # one row an item; the bands are made by all tasks after it
        keyed = assigners.expression_bands(arrived, 5, 2).select("item_id", "cluster_id", "band", "bucket")
        return drained(spark, assigners.bucket_state_stream(keyed))
    finally:
        if old is None:
            spark.conf.unset(key)
        else:
            spark.conf.set(key, old)


@R("stream_memory_sink", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def _(spark, d):
    name = f"events_{uuid.uuid4().hex[:8]}"
    counts = event_stream(spark, d).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    counts.writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", scratch(spark, "stream-state")).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


@R("stream_rate_source", "SELECT 0::BIGINT AS first, true AS gapless, true AS whole_batches")
def _(spark, d):
    """Batches of 100 numbers from the rate source, until some have arrived: they begin at 0 and lack none."""
    out = scratch(spark, "rate")
    source = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", 100).option("numPartitions", 2).load()
    query = source.writeStream.format("parquet").option("path", out).option("checkpointLocation", scratch(spark, "stream-state")).trigger(processingTime="200 milliseconds").start()
    try:
        while len(query.recentProgress) < 3 and query.isActive:
            query.awaitTermination(1)
    finally:
        query.stop()
    n = F.count(F.lit(1))
    return spark.read.parquet(out).agg(F.min("value").alias("first"), (F.max("value") + 1 == n).alias("gapless"), (n % 100 == 0).alias("whole_batches"))


@R("user_day_items", "SELECT user_id, ts::DATE AS day, list_sort(list(DISTINCT event_type)) AS tokens FROM events GROUP BY 1, 2")
def _(spark, d):
    return table(spark, d, "events").groupBy("user_id", F.col("ts").cast("date").alias("day")).agg(F.sort_array(F.collect_set("event_type")).alias("tokens"))
