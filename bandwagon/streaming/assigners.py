"""Assignment of streamed items.

* ``assign_with_model``: a fixed model; the stream joins the static bucket index and modes.
* ``refreshing_assigner``: each micro-batch is assigned, its votes are added, and the modes are made anew.
* ``StatefulBuckets``: a bucket keeps the clusters of the items that it has seen (with a time to live), so an
  arriving item's shortlist grows with the stream itself.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from bandwagon.functions.hashing import AffineFamily, bands
from bandwagon.operators import assign, centroids, index
from bandwagon.sources.tables import written


def event_items(events: DataFrame) -> DataFrame:
    """Each event as an item of four attributes: type, key of its properties, hour, size of its value."""
    k = F.get_json_object("props", "$.k").cast("int")
    tokens = F.array(F.concat(F.lit("type="), "event_type"), F.concat(F.lit("k="), F.floor(k / 10).cast("string")), F.concat(F.lit("hour="), F.hour("ts").cast("string")), F.concat(F.lit("value="), F.floor(F.col("value") / 20).cast("string")))
    return events.select(F.col("event_id").alias("item_id"), tokens.alias("tokens"), "event_type", "ts")


def expression_bands(items: DataFrame, b: int, r: int, seed: int = 1) -> DataFrame:
    """item_id, tokens (and what else items have), band, bucket by JVM expressions only, for streams."""
    kind = items.schema["tokens"].dataType.elementType
    more = [F.col(c) for c in items.columns if c not in ("item_id", "tokens")]
    return items.withColumn("x", F.explode(bands(AffineFamily(b * r, seed).signature(F.col("tokens"), kind), b, r))).select("item_id", "tokens", *more, "x.band", "x.bucket")


def assign_with_model(items: DataFrame, rows: DataFrame, labels: DataFrame, modes: DataFrame, b: int, r: int) -> DataFrame:
    """item_id, cluster_id, distance of one (micro-)batch under a fixed model; items without a known bucket get a full search."""
    keyed = expression_bands(items, b, r)
    known = index.label_index(rows, labels).select("band", "bucket", "cluster_id")
    wide = keyed.join(known, ["band", "bucket"]).select("item_id", "tokens", "cluster_id").join(modes, "cluster_id")
    from bandwagon.functions.distance import mismatch

    near = wide.groupBy("item_id").agg(F.min(F.struct(mismatch(F.col("tokens"), F.col("mode")).alias("distance"), "cluster_id")).alias("x")).select("item_id", "x.cluster_id", "x.distance")
    near = written(near, "near")
    rest = items.join(near.select("item_id"), "item_id", "left_anti")
    return near.unionByName(assign.assign_exhaustive(rest, modes))


def run_available(stream: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    """All available input through ``each(batch, number)``, then stop."""
    query = stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()


def refreshing_assigner(spark: SparkSession, modes: DataFrame, out: str) -> Callable[[DataFrame, int], None]:
    """foreachBatch function: assigns a batch to the present modes, appends the labels, adds votes and refreshes the modes."""
    state = {"modes": modes, "votes": None}

    def each(batch: DataFrame, number: int) -> None:
        items = written(batch.select("item_id", "tokens"), "batch")
        labels = written(assign.assign_exhaustive(items, state["modes"]), "labels")
        labels.withColumn("batch", F.lit(number)).write.mode("append").parquet(out)
        new = centroids.votes(items, labels)
        if state["votes"] is not None:
            new = new.unionByName(state["votes"]).groupBy("cluster_id", "pos", "token").agg(F.sum("votes").alias("votes"))
        state["votes"] = written(new, "votes")
        state["modes"] = written(centroids.kept_when_empty(centroids.modes_from_votes(state["votes"]), state["modes"]), "modes")

    return each


#: Rows that a bucket emits together.
EMITTED = 10_000


class StatefulBuckets(StatefulProcessor):
    """Key: (band, bucket). State: cluster -> members. Emits, for each arriving item, the clusters that the bucket knew before it (smaller ids first)."""

    def __init__(self, ttl_ms: int = 0):
        self.ttl_ms = ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.known = handle.getMapState("known", "cluster int", "members long", self.ttl_ms or None)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        known = {k[0]: v[0] for k, v in self.known.iterator()}  # read and written once for all items of a call
        parts = [(pdf.item_id.to_numpy(), pdf.cluster_id.to_numpy()) for pdf in rows]  # 12 bytes an item; the parts of a call come in no order
        ids, clusters = (np.concatenate(x) for x in zip(*parts, strict=True))
        order = np.argsort(ids, kind="stable")
        ids, clusters = ids[order], clusters[order]
        met, first, counts = np.unique(clusters, return_index=True, return_counts=True)
        fresh = sorted((at, c) for c, at in zip(met.tolist(), first.tolist(), strict=True) if c not in known)
        lists = [np.array(sorted(known), np.int32)]  # what the bucket knows, from one new cluster to the next
        for _, c in fresh:
            lists.append(np.sort(np.append(lists[-1], np.int32(c))))
        names = np.empty(len(lists), object)
        names[:] = lists
        which = np.searchsorted(np.array([at for at, _ in fresh], np.int64), np.arange(len(ids)))
        for a in range(0, len(ids), EMITTED):
            some = ids[a : a + EMITTED]
            yield pd.DataFrame({"item_id": some, "band": np.full(len(some), key[0], np.int32), "bucket": np.full(len(some), key[1], np.int64), "clusters": names[which[a : a + EMITTED]]})
        for c, n in zip(met.tolist(), counts.tolist(), strict=True):
            self.known.updateValue((c,), (known.get(c, 0) + n,))

    def close(self) -> None:
        pass


def bucket_state_stream(keyed: DataFrame, ttl_ms: int = 0) -> DataFrame:
    """keyed: streaming (item_id, cluster_id, band, bucket). Needs the RocksDB state store.

    ttl_ms: a cluster that no item has brought to a bucket for so long is forgotten there; 0: never.
    """
    schema = "item_id long, band int, bucket long, clusters array<int>"
    return keyed.groupBy("band", "bucket").transformWithStateInPandas(StatefulBuckets(ttl_ms), schema, "Append", "ProcessingTime" if ttl_ms else "None")
