"""WARC fixity, shard tables, media columns."""

from __future__ import annotations

import hashlib
import io
import struct
from collections import Counter
from fractions import Fraction
from zlib import crc32

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from bandwagon.llm import media_columns, shard_table, warc_fixity
from bandwagon.llm._tables import written
from bandwagon.llm.queries import _slots_by_turns

# WARC


@pytest.fixture(scope="module")
def records(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    copies = pages.withColumn("shift", F.explode(F.sequence(F.lit(0), F.lit(3000), F.lit(100))))
    many = copies.select((F.col("page_id") + F.col("shift")).alias("page_id"), warc_fixity.record_bytes(F.col("url"), F.col("html")).alias("record"))
    return written(many, "records")


def test_record_form(spark):
    r = spark.createDataFrame([("http://x/ü", "<p>ä</p>"), (None, None)], "u string, h string").select(warc_fixity.record_bytes(F.col("u"), F.col("h")).alias("r")).collect()
    head, body = bytes(r[0].r).split(b"\r\n\r\n", 1)
    assert b"Content-Length: 9" in head
    assert body == "<p>ä</p>".encode() + b"\r\n\r\n"
    assert b"Content-Length: 0" in bytes(r[1].r)


def faults(report):
    return {(r.page_id, r.status) for r in report.where("status <> 'intact'").collect()}


def test_exactly_the_damage_is_found(records):
    """Changed, shortened, lost and additional records: those and no others, in place and by key."""
    end = lambda n: F.substring(F.col("record"), F.lit(1), F.octet_length("record") - n)
    one = records.where("page_id < 100").dropDuplicates(["page_id"])
    rest = records.where("page_id >= 100")
    records = written(one.unionByName(rest), "records")
    keys = {r.page_id for r in one.select("page_id").collect()}
    assert {5, 17, 40, 41} <= keys
    other = records.where("page_id not in (40, 41)").withColumn("record", F.when(F.col("page_id") == 5, F.concat("record", F.encode(F.lit("!"), "UTF-8"))).when(F.col("page_id") == 17, end(3)).otherwise(F.col("record")))
    added = records.where("page_id in (7, 3)").withColumn("record", end(1)).unionByName(records.where("page_id = 8").withColumn("page_id", F.lit(9_999_999).cast("long")))
    report = written(warc_fixity.fixity_report(records, written(other.unionByName(added), "other")), "report")
    assert faults(report) == {(5, "damaged"), (17, "damaged"), (40, "missing"), (41, "missing"), (3, "extra"), (7, "extra"), (9_999_999, "extra")}
    assert report.where("status <> 'extra'").count() == records.count()
    assert report.where("status = 'extra' and (ordinal is not null or rec_offset is not null)").count() == 0
    back = warc_fixity.fixity_report(other.unionByName(added), records)
    assert faults(back) == {(5, "damaged"), (17, "damaged"), (40, "extra"), (41, "extra"), (3, "missing"), (7, "missing"), (9_999_999, "missing")}
    assert faults(warc_fixity.fixity_report(records, records)) == set()


def test_repeated_keys_and_records_without_a_key(spark):
    row = lambda k, x: (k, bytearray(x))
    a = [row(1, b"a"), row(1, b"a"), row(1, b"b"), row(None, b"x"), row(None, b"x"), row(None, b"y"), row(2**62, b"far")]
    b = [row(1, b"a"), row(1, b"c"), row(None, b"x"), row(None, b"z"), row(2**62, b"far")]
    make = lambda rows: spark.createDataFrame(rows, "page_id long, record binary")
    got = Counter((r.page_id, r.status) for r in warc_fixity.fixity_report(make(a), make(b)).collect())
    assert got == Counter({(1, "intact"): 1, (1, "damaged"): 1, (1, "missing"): 1, (None, "intact"): 1, (None, "missing"): 2, (None, "extra"): 1, (2**62, "intact"): 1})
    assert Counter(r.status for r in warc_fixity.fixity_report(make(a), make([])).collect()) == {"missing": 7}
    assert Counter(r.status for r in warc_fixity.fixity_report(make([]), make(a)).collect()) == {"extra": 7}


def test_only_wrong_branches_are_opened(records):
    damaged = warc_fixity.damaged_copy(records)
    ours, theirs = (written(warc_fixity.leaves(x), "leaves") for x in (records, damaged))
    height = warc_fixity.height_for(ours, theirs)
    a, b = warc_fixity.tree(ours, height, "n"), warc_fixity.tree(theirs, height, "n")
    assert [x.count() for x in (a[-1], b[-1])] == [1, 1]
    assert a[-1].first().records == records.count()
    found = {r.place for r in warc_fixity.audit(a, b).collect()}
    sets = lambda rows: {k: Counter(d) for k, d in rows.groupBy("place").agg(F.collect_list("digest")).collect()}
    x, y = sets(ours), sets(theirs)
    assert found == {k for k in x.keys() | y.keys() if x.get(k) != y.get(k)}
    assert found


def test_offsets_are_gapless(records):
    rows = warc_fixity.leaves(records).collect()
    per = {}
    for r in rows:
        per.setdefault(r.archive, []).append(r)
    for group in per.values():
        group.sort(key=lambda r: r.ordinal)
        assert [r.rec_offset for r in group] == list(np.cumsum([0, *(r.rec_length for r in group)])[:-1])


def test_warc_hostile(spark):
    rows = spark.createDataFrame([(1, "u", "a"), (1, "u", "a"), (None, None, None), (2, "u", "")], "page_id long, url string, html string")
    rec = rows.select("page_id", warc_fixity.record_bytes(F.col("url"), F.col("html")).alias("record"))
    assert warc_fixity.fixity_report(rec, rec).count() == 4
    assert warc_fixity.fixity_report(rec.limit(0), rec.limit(0)).count() == 0


# shard table


def test_table_equals_the_plain_loop(spark):
    names = shard_table.shard_names(5)
    got = {r.slot: r.shard for r in shard_table.lookup_table(spark, names, 211).collect()}
    assert [got[i] for i in range(211)] == _slots_by_turns(names, 211)


def test_loads_are_even_and_little_moves(spark):
    names = shard_table.shard_names(7)
    a = written(shard_table.lookup_table(spark, names, 503), "a")
    b = written(shard_table.lookup_table(spark, names[:-1], 503), "b")
    sizes = Counter(r.shard for r in a.collect()).values()
    assert max(sizes) - min(sizes) <= 1
    assert shard_table.moved_share(a, b).first().moved_share < 0.35


def test_table_refuses(spark):
    for shards, slots in (([], 11), (["a"], 10), (["a"] * 11, 11), (["a"], 10_009)):
        with pytest.raises(ValueError, match="prime"):
            shard_table.lookup_table(spark, shards, slots)


def test_placing_hostile(spark, hostile):
    t = written(shard_table.lookup_table(spark, shard_table.shard_names(3), 31), "t")
    out = shard_table.place(hostile, "doc_id", t, 31)
    assert out.count() == hostile.count()
    assert len({r.shard for r in out.where("doc_id = 10").collect()}) == 1
    assert shard_table.place(hostile.limit(0), "doc_id", t, 31).count() == 0
    with pytest.raises(ValueError, match="already"):
        shard_table.place(hostile.withColumn("slot", F.lit(1)), "doc_id", t, 31)
    text = out._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" in text
    assert "Python" not in text


# media


@pytest.mark.parametrize("shape", [(1, 1), (5, 7), (64, 64), (3, 9, 3)])
def test_formats_round_trip(shape):
    x = np.random.default_rng(1).integers(0, 256, shape).astype(np.uint8)
    if len(shape) == 2:
        assert np.array_equal(media_columns.decode(media_columns.encode_pgm(x)), x)
        assert np.array_equal(media_columns.decode(media_columns.encode_bmp(x)), x)
    else:
        assert np.array_equal(media_columns.decode(media_columns.encode_ppm(x)), x)
        assert np.array_equal(media_columns.decode(media_columns.encode_bmp(x)), x)


def test_plain_netpbm_with_comments():
    assert media_columns.decode(b"P2 # c\n# more\n2 1\n100\n0 100\n").tolist() == [[0, 255]]
    for bad in (b"", None, b"P5\n4 4\n255\nxx", b"BM", b"GIF89a", b"BM" + bytes(60)):
        assert media_columns.decode(bad) is None


def test_bitmaps_and_palettes():
    assert media_columns.decode(b"P1\n3 2\n1 0 1\n011").tolist() == [[0, 255, 0], [255, 0, 0]]
    assert media_columns.decode(b"P4\n10 2\n" + bytes([0b10000000, 0b01000000, 0, 0])).tolist() == [[0, *[255] * 8, 0], [255] * 10]
    head = lambda bits, colours, at: struct.pack("<2sIHHIIiiHHIIiiII", b"BM", 0, 0, 0, at, 40, 3, -1, 1, bits, 0, 0, 0, 0, colours, 0)
    two = bytes([0, 0, 255, 0, 255, 0, 0, 0])  # red, blue
    assert media_columns.decode(head(1, 2, 62) + two + bytes([0b01000000, 0, 0, 0])).tolist() == [[[255, 0, 0], [0, 0, 255], [255, 0, 0]]]
    assert media_columns.decode(head(4, 2, 62) + two + bytes([0x10, 0x10, 0, 0])).tolist() == [[[0, 0, 255], [255, 0, 0], [0, 0, 255]]]
    assert media_columns.decode(head(4, 2, 62) + two + bytes([0x20, 0, 0, 0])) is None  # a colour beyond the palette
    assert media_columns.decode(head(8, 255, 62) + two + bytes(4)) is None  # a palette beyond the file


@pytest.mark.parametrize("bad", [b"P2 1 1 255 xx", b"P2 1 1 255 -1", b"P2 1 1 0 0", b"P5 9999999 999999999 255 x", b"P3 1 1 255 1 2", b"P2 1 1 255 99999999999999999999", b"P1 2 1 12", b"P4 99 99 x"])
def test_damaged_netpbm_is_none(bad):
    assert media_columns.decode(bad) is None


@given(st.sampled_from([b"P1 ", b"P2 ", b"P3 2 1 255 ", b"P4 3 3 ", b"P5 2 2 255 ", b"P6 1 1 70000 ", b"P5 1 1 300 ", b"BM"]), st.one_of(st.binary(max_size=140), st.text(alphabet="0123456789 -#x\n", max_size=40).map(str.encode)))
@settings(max_examples=600, deadline=None)
def test_no_bytes_crash_the_decoder(start, rest):
    got = media_columns.decode(start + rest)
    assert got is None or got.dtype == np.uint8


@given(st.integers(0, 139), st.integers(0, 255), st.booleans())
@settings(max_examples=400, deadline=None)
def test_no_damaged_bmp_crashes_the_decoder(at, value, grey):
    whole = bytearray(media_columns.encode_bmp(np.arange(60, dtype=np.uint8).reshape((10, 6) if grey else (4, 5, 3))))
    whole[at % len(whole)] = value
    got = media_columns.decode(bytes(whole))
    assert got is None or got.dtype == np.uint8


@pytest.mark.parametrize("shape", [(4, 4), (7, 13), (64, 3), (1, 1)])
def test_area_means(shape):
    x = np.random.default_rng(2).integers(0, 256, shape).astype(float)
    fine = np.repeat(np.repeat(x, 8, 0), 9, 1)  # both edges of every cell are whole samples here
    want = fine.reshape(8, shape[0], 9, shape[1]).mean((1, 3))
    assert media_columns.area_resize(x, 8, 9) == pytest.approx(want)


def test_text_payloads(hostile):
    rows = media_columns.text_media(hostile, F.col("doc_id"), F.col("text")).collect()
    texts = [(r.doc_id, r.text or "") for r in hostile.select("doc_id", "text").collect()]
    assert len(rows) == len(texts)
    want = {}
    for i, t in texts:
        b = t.encode()
        p = b.ljust(max(1, -(-len(b) // 64)) * 64, b"\0")
        n = len(p) // 64
        if n % 3 == 2:  # the file's form once more, by hand
            lines = [p[64 * k : 64 * k + 64] for k in range(n)]
            ramp = b"".join(bytes([v, v, v, 0]) for v in range(256))
            stored = struct.pack("<2sIHHI", b"BM", 1078 + len(p), 0, 0, 1078) + struct.pack("<IiiHHIIiiII", 40, 64, n, 1, 8, 0, len(p), 2835, 2835, 256, 0) + ramp + b"".join(reversed(lines))
        else:
            stored = (f"P6\n64 {n // 3}\n255\n" if n % 3 == 0 else f"P5\n64 {n}\n255\n").encode() + p
        want[i] = (len(b), len(p), hashlib.sha256(p).hexdigest(), crc32(p[-64:]), len(stored), hashlib.sha256(stored).hexdigest())
    for r in rows:
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32, r.media_bytes, r.media_sha256) == want[r.doc_id]
        assert np.load(io.BytesIO(r.tile)).shape == (32, 32)
    feature = {r.doc_id: r.feature for r in rows}
    assert feature[1] == feature[2] != feature[9]


def plain_cells(samples, height, width):
    """Area means by exact fractions, cell by cell."""
    h, w = samples.shape
    out = [[Fraction(0)] * width for _ in range(height)]
    for i in range(height):
        for j in range(width):
            top, bottom, left, right = Fraction(i * h, height), Fraction((i + 1) * h, height), Fraction(j * w, width), Fraction((j + 1) * w, width)
            for y in range(int(top), min(h, -int(-bottom // 1))):
                for x in range(int(left), min(w, -int(-right // 1))):
                    out[i][j] += (min(bottom, y + 1) - max(top, y)) * (min(right, x + 1) - max(left, x)) * int(samples[y, x])
            out[i][j] /= Fraction(h * w, height * width)
    return out


@pytest.mark.parametrize("n", [1, 4, 10])
def test_features_by_exact_fractions(spark, n):
    """Grey maps of n rows of 64 samples."""
    text = "".join(chr(40 + (k * k) % 80) for k in range(64 * n - 5))
    r = media_columns.text_media(spark.createDataFrame([(1, text)], "doc_id long, text string"), F.col("doc_id"), F.col("text")).first()
    samples = np.frombuffer(text.encode().ljust(64 * n, b"\0"), np.uint8).reshape(n, 64)
    cells = plain_cells(samples, 8, 9)
    bits = "".join("1" if row[k + 1] > row[k] else "0" for row in cells for k in range(8))
    tile = np.load(io.BytesIO(r.tile))
    assert r.feature == f"{int(bits, 2):016x}-{crc32(r.tile):08x}"
    assert all(abs(int(tile[i, j]) - v) <= Fraction(1, 2) + Fraction(1, 1000) for i, row in enumerate(plain_cells(samples, 32, 32)) for j, v in enumerate(row))


def test_written_tiles(spark, hostile, tmp_path):
    media_columns.write_tiles(media_columns.text_media(hostile, F.col("doc_id"), F.col("text")), f"{tmp_path}/tiles", "doc_id")
    rows = spark.read.parquet(f"{tmp_path}/tiles").collect()
    assert len(rows) == hostile.count()
    assert all(np.load(io.BytesIO(r.tile)).dtype == np.uint8 for r in rows)


def test_image_features(spark):
    x = np.random.default_rng(3).integers(0, 256, (40, 50)).astype(np.uint8)
    images = spark.createDataFrame([(1, bytearray(media_columns.encode_pgm(x))), (2, bytearray(b"none")), (3, None)], "i int, image binary")
    rows = {r.i: r for r in media_columns.image_features(images, "image").collect()}
    assert (rows[1].height, rows[1].width, rows[2].tile, rows[3].dhash) == (40, 50, None, None)
    assert np.load(io.BytesIO(rows[1].tile)).shape == (32, 32)
    with pytest.raises(ValueError, match="already"):
        media_columns.image_features(images.withColumn("Tile", F.lit(1)), "image")
    bright = media_columns.difference_hash(np.clip(x.astype(int) + 1, 0, 255))
    assert bin(int(bright, 16) ^ int(rows[1].dhash, 16)).count("1") <= 8
