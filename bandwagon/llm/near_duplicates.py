"""Near-duplicate documents by b-bit MinHash, confirmed on full shingle sets.

A document's set is its distinct k-word shingles.  Of each of 256 minima the two lowest bits are kept,
packed as two planes of four 64-bit integers; bands of full minima give candidates; equal bits, corrected for chance
collisions, estimate the similarity; pairs well below the threshold go, all others are confirmed on the
full sets.

No bucket is ever expanded into pairs.  Equal sets are one class from the start.  Each bucket has a centre, the
member that shares its buckets with most others, and each class is confirmed against one centre.  After that,
only buckets that still hold several components are looked at again: classes outside the largest component that
they meet (the hub) against the others of that hub, by their differences from the hub's set, inside a join
condition, so that a pair is a row only if it is a link.  No pair that shares a bucket is left unseen.

Defined results: null text, or text without a word, has an empty set and no links; rows with a null
doc_id take part in no group and come back with component_id null and kept true; repeated rows fall in
one class; an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bandwagon.llm._tables import forget, free_name, written
from bandwagon.llm._words import Words, mix, text_chunks

MINIMA = 256
WORDS = MINIMA // 64


@dataclass(frozen=True)
class Params:
    """A pair at the threshold of 0.8 shares no band with a probability of 3e-6 (32 bands of 5 minima)."""

    shingle: int = 5
    percent: int = 80
    bands: int = 32
    rows: int = 5
    #: Pairs whose estimate lies so far below the threshold (over 5 standard errors) aren't confirmed.
    margin: float = 0.16


_SEEDS = mix(np.arange(1, MINIMA + 1, dtype=np.uint64)) | np.uint64(1)


def _sets(data: np.ndarray, offsets: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle digests of each row, sorted, and their bounds. Rows with fewer than k words have one shingle of all."""
    words = Words(data, offsets)
    digest = words.digests(lower=True)
    runs, bounds = words.runs(digest, k)
    n = np.diff(words.first)
    row = np.repeat(np.arange(words.rows), np.diff(bounds))
    short = np.flatnonzero((n > 0) & (n < k))
    if len(short):
        from bandwagon.llm._words import _BASES, _spans

        runs = np.concatenate([runs, _spans(digest, words.first[short], words.first[short + 1], _BASES[0])])
        row = np.concatenate([row, short])
    order = np.lexsort((runs, row))
    runs, row = runs[order], row[order]
    new = np.ones(len(runs), bool)
    new[1:] = (runs[1:] != runs[:-1]) | (row[1:] != row[:-1])
    return runs[new], np.searchsorted(row[new], np.arange(words.rows + 1))


def _minima(sets: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """MINIMA x rows with a set: smallest value of each hash function."""
    at = bounds[:-1]
    out = np.empty((MINIMA, len(at)), np.uint32)
    for i in range(MINIMA):
        out[i] = np.minimum.reduceat((sets * _SEEDS[i]) >> np.uint64(32), at)
    return out


def _fold(columns: np.ndarray, salt: int) -> np.ndarray:
    """One digest for each column of a (values x rows) array."""
    out = np.full(columns.shape[1], salt * 0x9E3779B97F4A7C15 % (1 << 64), np.uint64)
    for v in columns:
        out = mix(out ^ v.astype(np.uint64))
    return out


def signatures(docs: DataFrame, doc_id: Column, text: Column, p: Params) -> DataFrame:
    """doc_id, n_shingles, set digests (two 64-bit sums), band keys, and the two planes of low bits."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts = []
            for i, j, data, off in text_chunks(batch.column(1), 1 << 19):
                sets, bounds = _sets(data, off, p.shingle)
                n = np.diff(bounds)
                some = np.flatnonzero(n)
                a, b, keys, low, high = np.zeros(j - i, np.uint64), np.zeros(j - i, np.uint64), np.zeros((j - i, p.bands), np.uint64), np.zeros((j - i, WORDS), np.uint64), np.zeros((j - i, WORDS), np.uint64)
                if len(some):
                    own = np.concatenate([bounds[some], bounds[-1:]])
                    a[some] = np.add.reduceat(mix(sets), own[:-1])
                    b[some] = np.add.reduceat(mix(sets ^ np.uint64(0xA0761D6478BD642F)), own[:-1])
                    small = _minima(sets, own)
                    for k in range(p.bands):
                        keys[some, k] = _fold(small[k * p.rows : (k + 1) * p.rows], k + 1)
                    mixed = mix(small.astype(np.uint64))
                    for plane, out in ((0, low), (1, high)):
                        bits = ((mixed >> np.uint64(plane)) & np.uint64(1)).astype(np.uint8)
                        out[some] = np.packbits(bits, axis=0).T.copy().view("<u8")
                parts.append((n, a, b, keys, low, high))
            n, a, b, keys, low, high = map(np.concatenate, zip(*parts, strict=True)) if parts else (np.zeros(0, np.int64), *(np.zeros(0, np.uint64),) * 2, *(np.zeros((0, k), np.uint64) for k in (p.bands, WORDS, WORDS)))
            lists = [pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1) * x.shape[1], pa.int32()), pa.array(x.ravel().view(np.int64))) for x in (keys, low, high)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(a.view(np.int64)), pa.array(b.view(np.int64)), *lists], names=["doc_id", "n_shingles", "set_a", "set_b", "bands", "low", "high"])

    return docs.select(doc_id.alias("doc_id"), text.alias("text")).mapInArrow(sign, "doc_id long, n_shingles long, set_a long, set_b long, bands array<long>, low array<long>, high array<long>")


def estimate(low_a: Column, high_a: Column, low_b: Column, high_b: Column) -> Column:
    """Collision-corrected similarity: unequal 2-bit values are counted by bits, and a quarter of unequal minima look equal."""
    unequal = sum((F.bit_count(low_a[i].bitwiseXOR(low_b[i]).bitwiseOR(high_a[i].bitwiseXOR(high_b[i]))) for i in range(WORDS)), F.lit(0))
    return ((1 - unequal / MINIMA) - 0.25) / 0.75


def components(edges: DataFrame, name: str = "components") -> DataFrame:
    """(node, root): smallest node that each node of the edges (a, b) can reach.

    Each round hangs every node on the smallest label around it and then lets it jump to its label's label.
    Labels are partially aggregated, so a node with very many edges is no burden; the driver sees one number a round.
    """
    both = written(edges.select(F.col("a").alias("n"), F.col("b").alias("m")).union(edges.select("b", "a")).where("n <> m").distinct(), name)
    last = labels = written(both.groupBy("n").agg(F.least("n", F.min("m")).alias("root")), name)
    while True:
        near = both.join(labels.select(F.col("n").alias("m"), F.col("root").alias("r")), "m").groupBy("n").agg(F.min("r").alias("r"))
        hung = labels.join(near, "n").select("n", "root", F.least("root", "r").alias("r"))
        # a root learns what any of its nodes has seen, then all nodes jump
        learnt = hung.groupBy(F.col("root").alias("k")).agg(F.min("r").alias("to"))
        jumped = hung.join(learnt, F.col("root") == F.col("k"), "left").select("n", "root", F.least("r", F.coalesce("to", "r")).alias("new"))
        step = written(jumped, name)
        moved = step.where("new <> root").limit(1).count()
        forget(last)
        last, labels = step, step.select("n", F.col("new").alias("root"))
        if not moved:
            forget(both)
            return labels.select(F.col("n").alias("node"), "root")


def _confirm(pairs: DataFrame, docs: DataFrame, p: Params) -> DataFrame:
    """The pairs (a, b) that are similar enough on their full sets. docs: (id, text), dealt by id."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            hit = np.zeros(n, bool)
            step = 64
            for at in range(0, n, step):
                part = batch.slice(at, step)
                sides = []
                for c in (2, 3):
                    got: list[np.ndarray] = []
                    for _, _, data, off in text_chunks(part.column(c)):
                        sets, bounds = _sets(data, off, p.shingle)
                        got += [sets[x:y] for x, y in zip(bounds[:-1], bounds[1:], strict=True)]
                    sides.append(got)
                for r, (x, y) in enumerate(zip(*sides, strict=True)):
                    both = np.intersect1d(x, y, assume_unique=True).size
                    hit[at + r] = both > 0 and 100 * both >= p.percent * (len(x) + len(y) - both)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(hit))

    left = pairs.join(docs.select(F.col("id").alias("a"), F.col("text").alias("ta")), "a")
    full = left.join(docs.select(F.col("id").alias("b"), F.col("text").alias("tb")), "b")
    return full.select("a", "b", "ta", "tb").mapInArrow(compare, "a long, b long")


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", p: Params = Params()) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest doc_id reachable), kept; one row per row of docs."""
    narrow = docs.select(F.col(f"`{doc_id}`").cast("long").alias("id"), F.col(f"`{text}`").alias("text"))
    signed = written(signatures(narrow, F.col("id"), F.col("text"), p), "signatures")
    whole = signed.where("doc_id is not null and n_shingles > 0")
    same = ["set_a", "set_b", "n_shingles"]
    classes = written(whole.groupBy(*same).agg(F.min("doc_id").alias("rep"), *(F.first(c).alias(c) for c in ("bands", "low", "high"))), "classes")

    # buckets with several classes; a bucket's centre is the member that shares its buckets with most others
    banded = classes.select("rep", F.explode("bands").alias("key"))
    shared = banded.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.min("rep").alias("x"), F.max("rep").alias("y")).where("x <> y").select("key", "n")
    members = written(banded.join(shared, "key"), "members")
    degrees = members.groupBy("rep").agg(F.sum("n").alias("degree"))
    ranked = members.join(degrees, "rep").groupBy("key").agg(F.max(F.struct("degree", (-F.col("rep")).alias("rep"))).alias("c"))
    centres = written(ranked.select("key", (-F.col("c.rep")).alias("centre")), "centres")  # so that the join below can split hot keys
    stars = members.join(centres, "key").where("rep <> centre").groupBy("rep", "centre").agg(F.count(F.lit(1)).alias("n"))
    best = stars.groupBy("rep").agg(F.max(F.struct("n", (-F.col("centre")).alias("c"))).alias("x")).select(F.col("rep").alias("a"), (-F.col("x.c")).alias("b"))
    texts = written(narrow.join(degrees.select(F.col("rep").alias("id")), "id", "left_semi"), "texts")
    planes = classes.select("rep", "low", "high", "n_shingles")

    # each class against one centre first: most links then lie inside one component
    left = best.join(planes.select(*_side("a")), "a")
    likely = left.join(planes.select(*_side("b")), "b").where(_likely(p)).select("a", "b")
    links = written(_confirm(likely, texts, p), "links")
    labels = components(links)

    # buckets with several components: the classes there, with the largest component that each one meets
    roots = members.select("key", "rep").join(labels.withColumnRenamed("node", "rep"), "rep", "left").select("key", "rep", F.coalesce("root", "rep").alias("root"))
    placed = written(roots.join(labels.groupBy("root").agg(F.count(F.lit(1)).alias("size")), "root", "left").select("key", "rep", "root", F.coalesce("size", F.lit(1)).alias("size")), "placed")
    mixed = placed.groupBy("key").agg(F.min("root").alias("x"), F.max("root").alias("y"), F.max(F.struct("size", (-F.col("root")).alias("r"))).alias("top")).where("x <> y").select("key", "top")
    mixed = written(mixed, "mixed")
    open_ = written(placed.join(mixed, "key").join(planes, "rep"), "open")
    hubs = open_.groupBy("rep").agg(F.max("top").alias("top"), F.first("root").alias("root"), F.first("n_shingles").alias("n_shingles"), *(F.first(c).alias(c) for c in ("low", "high"))).withColumn("hub", -F.col("top.r")).drop("top")
    open_rows = written(hubs, "hubs")
    inside = _near_hubs(open_rows, texts, p)
    across = _across(open_.join(open_rows.select("rep", "hub"), "rep"), p)
    more = written(inside.unionByName(_confirm(written(across, "across"), texts, p)), "links")
    if more.limit(1).count():
        labels = components(links.unionByName(more))

    roots = classes.join(labels, F.col("rep") == F.col("node"), "left").select(*(F.col(x).alias(f"r_{x}") for x in same), F.coalesce("root", "rep").alias("component"))
    out = signed.drop("bands", "low", "high").join(roots, [F.col(x) == F.col(f"r_{x}") for x in same], "left")
    own = F.when(F.col("n_shingles") > 0, F.coalesce("component", "doc_id")).otherwise(F.col("doc_id"))
    own = F.when(F.col("doc_id").isNotNull(), own)
    return out.select("doc_id", "n_shingles", own.alias("component_id"), F.coalesce(own == F.col("doc_id"), F.lit(True)).alias("kept"))


def _side(x: str) -> list[Column]:
    return [F.col("rep").alias(x), F.col("low").alias(f"low_{x}"), F.col("high").alias(f"high_{x}"), F.col("n_shingles").alias(f"n_{x}")]


def _estimate() -> Column:
    return estimate(F.col("low_a"), F.col("high_a"), F.col("low_b"), F.col("high_b"))


def _likely(p: Params) -> Column:
    """Sizes that allow a link, and an estimate that doesn't rule it out."""
    return (100 * F.least("n_a", "n_b") >= p.percent * F.greatest("n_a", "n_b")) & (_estimate() >= p.percent / 100 - p.margin)


#: Classes of one hub that a block of the join below holds.
BLOCK = 500


def _near_hubs(rows: DataFrame, texts: DataFrame, p: Params) -> DataFrame:
    """Links between different components of one hub, exact, without a row for any pair that is no link.

    Each class is written as its difference from the hub's set: what it lacks and what it adds.  For two classes the
    intersection is |hub| - |both lacks together| + |common additions|, which the join condition computes.  Pairs
    inside the hub's own component need no look, so one side holds only the classes outside of it.  Blocks of the
    other side bound what a task holds.
    """

    def differ(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sides = []
            for c in (1, 2):
                got: list[np.ndarray] = []
                for _, _, data, off in text_chunks(batch.column(c)):
                    sets, bounds = _sets(data, off, p.shingle)
                    got += [sets[x:y] for x, y in zip(bounds[:-1], bounds[1:], strict=True)]
                sides.append(got)
            lacks, adds, size = [], [], []
            for own, hub in zip(*sides, strict=True):
                lacks.append(np.setdiff1d(hub, own, True).view(np.int64))
                adds.append(np.setdiff1d(own, hub, True).view(np.int64))
                size.append(len(hub))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(lacks, pa.list_(pa.int64())), pa.array(adds, pa.list_(pa.int64())), pa.array(size, pa.int64())], names=["rep", "lacks", "adds", "hub_size"])

    pairs = rows.select("rep", "hub").join(texts.select(F.col("id").alias("rep"), F.col("text").alias("own")), "rep").join(texts.select(F.col("id").alias("hub"), F.col("text").alias("theirs")), "hub")
    deltas = pairs.select("rep", "own", "theirs").mapInArrow(differ, "rep long, lacks array<long>, adds array<long>, hub_size long")
    full = written(rows.join(deltas, "rep"), "differences")
    blocks = full.groupBy("hub").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("blocks"), F.count_if(F.col("root") != F.col("hub")).alias("out")).where("out > 0")
    full = full.join(blocks, "hub")
    cols = lambda x: [*_side(x), *(F.col(c).alias(f"{c}_{x}") for c in ("root", "lacks", "adds"))]
    left = full.where("root <> hub").select("hub", "hub_size", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), *cols("a"))
    right = full.select(F.col("hub").alias("h"), F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int").alias("k"), *cols("b"))
    both = F.col("hub_size") - F.size(F.array_union("lacks_a", "lacks_b")) + F.size(F.array_intersect("adds_a", "adds_b"))
    once = (F.col("root_b") == F.col("h")) | (F.col("a") > F.col("b"))
    link = 100 * both >= p.percent * (F.col("n_a") + F.col("n_b") - both)
    return left.join(right, (F.col("hub") == F.col("h")) & (F.col("block") == F.col("k")) & (F.col("root_a") != F.col("root_b")) & once & _likely(p) & link).select("a", "b")


def _across(rows: DataFrame, p: Params) -> DataFrame:
    """Likely pairs of one bucket with different components and different hubs; few, and all confirmed on their texts."""
    several = written(rows.groupBy("key").agg(F.min("hub").alias("x"), F.max("hub").alias("y")).where("x <> y").select("key"), "several")
    rows = rows.join(several, "key")
    left = rows.select("key", F.col("root").alias("ra"), F.col("hub").alias("ha"), *_side("a"))
    right = rows.select(F.col("key").alias("k"), F.col("root").alias("rb"), F.col("hub").alias("hb"), *_side("b"))
    return left.join(right, (F.col("key") == F.col("k")) & (F.col("a") > F.col("b")) & (F.col("ra") != F.col("rb")) & (F.col("ha") != F.col("hb")) & _likely(p)).select("a", "b").distinct()


def keep_first(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", p: Params = Params()) -> DataFrame:
    """docs without the documents that have a smaller one in their group; columns stay. Repeated rows of a kept id stay."""
    other = free_name(docs, "__gone")
    gone = near_duplicates(docs, doc_id, text, p).where("not kept").select(F.col("doc_id").alias(other)).distinct().hint("shuffle_hash")
    return docs.join(gone, F.col(f"`{doc_id}`") == F.col(other), "left_anti")
