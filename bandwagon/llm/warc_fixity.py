"""Fixity audit of WARC replicas with Merkle trees.

Each record's bytes are hashed once.  A leaf holds the records of one key, and a node covers a fixed range of
keys: FAN leaves, FAN * FAN leaves and so on, up to one root for the whole collection.  As archive files are
filled in the order of keys, each range is an ordered run of offsets in them.  Borders don't depend on which
records are there, so a lost, an added or a longer record changes the nodes above it and no others.  Two replicas
are compared root first; only below nodes that differ does the audit go down, so intact parts cost nothing, and
records are held against each other only at keys whose leaves differ.

Only digests and lengths are shuffled, never record bytes.  Equal records of one key are one entry of its leaf, with
their number; a leaf is as large as the number of different records under one key.

Defined results: null html is an empty body and a null url an empty address; a record without a page_id has a
leaf by its digest, in archive files of their own (negative numbers); repeated rows are records of their own; an
empty table gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bandwagon.llm._tables import written
from bandwagon.llm.shard_table import key_hash

FAN = 32
#: page_ids in one archive file.
PER_ARCHIVE = 1024


def record_bytes(url: Column, body: Column) -> Column:
    """A WARC 1.1 resource record."""
    body = F.encode(F.coalesce(body, F.lit("")), "UTF-8")
    head = F.concat(F.lit("WARC/1.1\r\nWARC-Type: resource\r\nWARC-Target-URI: "), F.coalesce(url, F.lit("")), F.lit("\r\nContent-Type: text/html\r\nContent-Length: "), F.octet_length(body).cast("string"), F.lit("\r\n\r\n"))
    return F.concat(F.encode(head, "UTF-8"), body, F.encode(F.lit("\r\n\r\n"), "UTF-8"))


#: Records without a key are spread over so many leaves below zero.
KEYLESS = 1 << 40


def leaves(records: DataFrame, key: str = "page_id", record: str = "record", per_archive: int = PER_ARCHIVE) -> DataFrame:
    """archive, ordinal, key, place, rec_offset, rec_length, digest: the records of each archive file in order.

    place: the number of the leaf.
    """
    narrow = records.select(F.col(key).cast("long").alias("key"), F.octet_length(record).cast("long").alias("rec_length"), F.sha2(record, 256).alias("digest"))
    placed = narrow.withColumn("place", F.coalesce("key", -1 - F.pmod(F.xxhash64("digest"), F.lit(KEYLESS)))).withColumn("archive", F.floor(F.col("place") / per_archive).cast("long"))
    order = Window.partitionBy("archive").orderBy("place", "digest")
    return placed.select("archive", (F.row_number().over(order) - 1).cast("long").alias("ordinal"), "key", "place", (F.sum("rec_length").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("rec_length")).alias("rec_offset"), "rec_length", "digest")


def _above(below: DataFrame, number: int) -> DataFrame:
    """The ranges over FAN nodes each."""
    entry = F.struct("place", F.concat_ws(":", F.col("place").cast("string"), F.col("records").cast("string"), F.col("bytes").cast("string"), "digest").alias("text"))
    grouped = below.groupBy(F.floor(F.col("place") / FAN).cast("long").alias("up")).agg(F.sort_array(F.collect_list(entry)).alias("children"), F.sum("records").alias("records"), F.sum("bytes").alias("bytes"))
    return grouped.select(F.lit(number).alias("level"), F.col("up").alias("place"), "records", "bytes", F.sha2(F.array_join("children.text", "\n"), 256).alias("digest"))


def height_for(*sides: DataFrame) -> int:
    """Levels of ranges, from a leaf up to where at most two nodes are left (keys below zero and others)."""
    height = 1
    for rows in sides:
        r = rows.agg(F.min("place").alias("low"), F.max("place").alias("high")).first()
        while r.low is not None and r.high // FAN**height - r.low // FAN**height > 1:
            height += 1
    return height


def tree(records: DataFrame, height: int, name: str) -> list[DataFrame]:
    """Levels 0 (leaves) to ``height``, then the root alone: level, place, records, bytes, digest."""
    entries = records.groupBy("place", "digest", "rec_length").agg(F.count(F.lit(1)).alias("n"))
    text = F.concat_ws(":", "digest", F.col("rec_length").cast("string"), F.col("n").cast("string"))
    leaf = entries.groupBy("place").agg(F.sort_array(F.collect_list(text)).alias("all"), F.sum("n").alias("records"), F.sum(F.col("n") * F.col("rec_length")).alias("bytes"))
    levels = [written(leaf.select(F.lit(0).alias("level"), "place", "records", "bytes", F.sha2(F.array_join("all", "\n"), 256).alias("digest")), name)]
    for k in range(1, height + 1):
        levels.append(written(_above(levels[-1], k), name))
    top = levels[-1].agg(F.sort_array(F.collect_list(F.struct("place", "records", "bytes", "digest"))).alias("r"), F.sum("records").alias("records"), F.sum("bytes").alias("bytes"))  # two rows at most
    text = F.array_join(F.transform("r", lambda x: F.concat_ws(":", x.place.cast("string"), x.digest)), "\n")
    levels.append(written(top.select(F.lit(height + 1).alias("level"), F.lit(0).cast("long").alias("place"), F.coalesce("records", F.lit(0)).alias("records"), F.coalesce("bytes", F.lit(0)).alias("bytes"), F.sha2(text, 256).alias("digest")), name))
    return levels


def _different(a: DataFrame, b: DataFrame) -> DataFrame:
    """Places whose nodes differ, or that only one side has."""
    sides = [t.select("place", F.struct("records", "bytes", "digest").alias(x)) for t, x in ((a, "ours"), (b, "theirs"))]
    return sides[0].join(sides[1], "place", "full_outer").where(~F.col("ours").eqNullSafe(F.col("theirs"))).select("place")


def audit(original: list[DataFrame], replica: list[DataFrame]) -> DataFrame:
    """place: the leaves that differ.  Each step opens only nodes that differ."""
    wrong = _different(original[-1], replica[-1])
    if not wrong.limit(1).count():
        return original[0].where("false").select("place")
    wrong = _different(original[-2], replica[-2])
    for a, b in zip(original[-3::-1], replica[-3::-1], strict=True):
        above = written(wrong.withColumnRenamed("place", "up"), "wrong")
        wrong = _different(*(t.withColumn("up", F.floor(F.col("place") / FAN).cast("long")).join(above, "up", "left_semi") for t in (a, b)))
    return wrong


def fixity_report(records: DataFrame, replica: DataFrame) -> DataFrame:
    """page_id, archive, ordinal, rec_offset, rec_length, record_sha256 and status of every record of the original, and of the records that only the replica has.

    Both take (page_id, record).  Status: intact; damaged (the replica has another record in its stead under the same
    key); missing (it has none); extra (a record of the replica without one in the original; it has no ordinal and no
    offset there).
    """
    ours, theirs = written(leaves(records), "leaves"), written(leaves(replica), "leaves")
    height = height_for(ours, theirs)
    wrong = written(audit(tree(ours, height, "nodes"), tree(theirs, height, "nodes")), "wrong")
    # records at leaves that differ: equal ones first, then what is left of a key in order
    copy = Window.partitionBy("place", "digest", "rec_length").orderBy("archive", "ordinal")
    same = ["place", "digest", "rec_length", "copy"]
    a, b = (written(t.join(wrong, "place", "left_semi").withColumn("copy", F.row_number().over(copy)), "open") for t in (ours, theirs))
    rest = Window.partitionBy("place").orderBy("digest", "rec_length", "copy")
    left, right = (x.join(y.select(*same), same, "left_anti").withColumn("n", F.row_number().over(rest)) for x, y in ((a, b), (b, a)))
    found = left.join(right.select("place", "n", F.lit(True).alias("other")), ["place", "n"], "left").select("archive", "ordinal", F.when(F.col("other"), "damaged").otherwise("missing").alias("status"))
    marked = ours.join(found, ["archive", "ordinal"], "left").select(F.col("key").alias("page_id"), "archive", "ordinal", "rec_offset", "rec_length", F.col("digest").alias("record_sha256"), F.coalesce("status", F.lit("intact")).alias("status"))
    extra = right.join(left.select("place", "n"), ["place", "n"], "left_anti")
    none = F.lit(None).cast("long")
    return marked.unionByName(extra.select(F.col("key").alias("page_id"), "archive", none.alias("ordinal"), none.alias("rec_offset"), "rec_length", F.col("digest").alias("record_sha256"), F.lit("extra").alias("status")))


def damaged_copy(records: DataFrame, one_in: int = 97) -> DataFrame:
    """A replica with faults for demonstrations, picked by a hash of the page_id: of ``one_in`` records one loses its last
    byte to an X, one is cut short by a byte, one is lost, and beside one stands a second record, cut short."""
    pick = key_hash(F.col("page_id")) % one_in
    size = F.octet_length("record")
    cut = F.substring(F.col("record"), F.lit(1), size - 1)
    whole = F.when(pick == 5, F.array(F.concat(cut, F.encode(F.lit("X"), "UTF-8")))).when(pick == 7, F.array(cut)).when(pick == 13, F.array("record", cut)).otherwise(F.array("record"))
    return records.where(pick != 11).select("page_id", F.explode(whole).alias("record"))
