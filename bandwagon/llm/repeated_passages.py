"""Passages repeated across documents, by prefix-partitioned sparse suffix trees.

The suffixes are those of each document's word sequence, cut at the window length.  An internal node at window
depth with two documents below it is a repeat, and neighbouring repeats add up to maximal ones.

* Prefixes.  Every window holds a smallest run of ``PREFIX`` words (by digest), its anchor, so only the suffixes
  at anchors are counted: how many rows have each prefix of 8 words, in pieces of some megabytes of documents.
  A prefix of one row can't lead to a repeat, and its suffixes go no further.
* Groups.  The other suffixes are sent with their words and the few before them that their windows reach back
  to, dealt by their prefix into memory-sized groups.  A prefix with more than ``HEAVY`` suffixes is
  lengthened to the whole window, so that its suffixes fall in many groups; below a whole window there is one
  node, and a piece sends it once, with its smallest doc_id.
* Trees.  A group takes its prefixes some megabytes at a time.  The suffixes are sorted by their words (ranks of
  1, 2, 4, ... words, doubled), and neighbours that agree over the whole window form the deep nodes; words are compared
  as words, not by digests.  Each node gives the smallest doc_id below it.

What comes back to a piece is one bit for each window that it had sent.  Within a piece equal suffixes are sent once.

Defined results: null text has no words; texts shorter than a window stay whole; a null doc_id counts
as larger than all others; rows with equal doc_id never remove each other; an empty table gives an
empty table; extra columns pass through.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bandwagon.llm._tables import written
from bandwagon.llm._words import Words, mix, text_chunks

WINDOW = 13
PREFIX = 8
#: Bytes of text in a piece, and of those that are hashed together; documents stay whole.
PIECE, TOGETHER = 4 << 20, 1 << 19
#: A prefix with more suffixes than this is lengthened: at some 100 bytes each, no prefix fills a noticeable part of a group.
HEAVY = 1 << 12
#: Bytes of words that are sorted together.
TREE = 3 << 20
_LAST = np.iinfo(np.int64).max
_PREFIXES = "bucket int, chunk long, start int, end int, digests binary, rows binary"
_SHARED = "chunk long, start int, end int, bucket int, bits binary, heavy binary"
_UNITS = "bucket int, chunk long, start int, end int, ids binary, several binary, sub binary, scopes binary, words binary"
_DEEP = "chunk long, start int, end int, bucket int, bits binary"


def _arrow(schema: str) -> pa.Schema:
    kinds = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}
    return pa.schema([(name, kinds[kind]) for name, kind in (x.split() for x in schema.split(", "))])


def _table(rows: list[tuple], schema: str) -> pa.Table:
    fields = _arrow(schema)
    cols = list(zip(*rows, strict=True)) or [[]] * len(fields)
    return pa.table([pa.array(c, f.type) for c, f in zip(cols, fields, strict=True)], schema=fields)


class Suffixes:
    """Anchors of a chunk of rows: the digest of each, its row, and the words from its first window's start to its last one's end."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, window: int, scope: np.ndarray | None = None):
        depth = min(PREFIX, window)
        words = Words(data, offsets)
        digest = words.digests()
        if scope is not None:  # rows of two scopes share no digest
            digest = mix(digest + np.repeat(scope, np.diff(words.first)))
        short, short_bounds = words.runs(digest, depth)
        counts = np.maximum(np.diff(words.first) - window + 1, 0)
        bounds = np.concatenate([[0], np.cumsum(counts)])
        at = np.arange(bounds[-1]) + np.repeat(short_bounds[:-1] - bounds[:-1], counts)
        best, where = short[at], at.copy()
        for k in range(1, window - depth + 1):
            other = short[at + k]
            less = other < best
            best = np.where(less, other, best)
            where[less] = at[less] + k
        fresh = np.ones(len(where), bool)
        fresh[1:] = where[1:] != where[:-1]
        if len(where):
            fresh[bounds[:-1][counts > 0]] = True
        first = np.flatnonzero(fresh)
        last = np.append(first, len(where))[1:] - 1
        row = np.repeat(np.arange(words.rows), counts)[first]
        start = np.arange(bounds[-1]) + np.repeat(words.first[:-1] - bounds[:-1], counts)
        self.digest, self.row = mix(best[first]) & np.uint64(0xFFFFFFFFFFFF0000), row  # mixed: the smallest of several are no even keys
        self.begin, self.end = start[first], start[last] + window


def _deal(digest: np.ndarray, groups: int) -> np.ndarray:
    """The group by leading bits."""
    return ((digest >> np.uint64(32)) * np.uint64(groups) >> np.uint64(32)).astype(np.int64)


class Anchors(NamedTuple):
    """All anchors of a piece.  chunk: number of the text chunk; node: number among the distinct digests."""

    chunks: list[tuple[int, int]]  # rows of each text chunk
    chunk: np.ndarray
    row: np.ndarray
    begin: np.ndarray
    end: np.ndarray
    node: np.ndarray
    digests: np.ndarray  # distinct, ascending
    rows: np.ndarray  # rows that have each


def _anchors(texts: pa.Array, scopes: pa.Array | None, window: int) -> Anchors:
    chunks, parts = [], []
    for i, j, data, off in text_chunks(texts, TOGETHER):
        s = Suffixes(data, off, window, None if scopes is None else scopes.slice(i, j - i).to_numpy(zero_copy_only=False).astype(np.uint64))
        parts.append((np.full(len(s.row), len(chunks), np.int32), s.row + i, s.begin, s.end, s.digest))
        chunks.append((i, j))
    chunk, row, begin, end, digest = map(np.concatenate, zip(*parts, strict=True)) if parts else (np.zeros(0, np.int64),) * 4 + (np.zeros(0, np.uint64),)
    order = np.argsort(digest, kind="stable")
    new = np.ones(len(order), bool)
    new[1:] = digest[order][1:] != digest[order][:-1]
    node = np.empty(len(order), np.int64)
    node[order] = np.cumsum(new) - 1
    head = np.flatnonzero(new)
    new[1:] |= row[order][1:] != row[order][:-1]  # in a node the rows ascend
    return Anchors(chunks, chunk, row, begin, end, node, digest[order][head], np.add.reduceat(new, head, dtype=np.int64) if len(head) else head)


def _pieces(batch: pa.RecordBatch) -> Iterator[tuple[int, int]]:
    """Runs of rows of one chunk."""
    if batch.num_rows:
        chunk = batch.column(0).to_numpy()
        edges = [0, *(np.flatnonzero(np.diff(chunk)) + 1).tolist(), batch.num_rows]
        yield from zip(edges, edges[1:], strict=False)


def _shared(heavy: int) -> Callable[[pa.Table], pa.Table]:
    """For a group's prefixes: which stand in two rows, and which in more than ``heavy``."""

    def judge(table: pa.Table) -> pa.Table:
        digests, rows, sizes = [], [], []
        for d, r in zip(table.column("digests").to_pylist(), table.column("rows").to_pylist(), strict=True):
            wide = np.zeros((len(d) // 6, 8), np.uint8)
            wide[:, 2:] = np.frombuffer(d, np.uint8).reshape(-1, 6)
            digests.append(wide.view("<u8").ravel())
            sizes.append(len(wide))
            rows.append(np.frombuffer(r, "<u2"))
        if not sizes:
            return _table([], _SHARED)
        all_ = np.concatenate(digests)
        order = np.argsort(all_, kind="stable")
        new = np.ones(len(order), bool)
        new[1:] = all_[order][1:] != all_[order][:-1]
        head = np.flatnonzero(new)
        pieces = np.diff(np.append(head, len(order)))
        total = np.add.reduceat(np.concatenate(rows)[order], head, dtype=np.int64)
        out, heavily = np.empty(len(order), bool), np.empty(len(order), bool)
        out[order], heavily[order] = np.repeat(total > 1, pieces), np.repeat(total > heavy, pieces)
        edges = np.concatenate([[0], np.cumsum(sizes)]).tolist()
        answers = []
        for k, (c, s, e, b) in enumerate(zip(*(table.column(x).to_pylist() for x in ("chunk", "start", "end", "bucket")), strict=True)):
            own, large = out[edges[k] : edges[k + 1]], heavily[edges[k] : edges[k + 1]]
            if own.any():
                answers.append((c, s, e, b, np.packbits(own).tobytes(), np.packbits(large).tobytes() if large.any() else None))
        return _table(answers, _SHARED)

    return judge


def _spaced(words: Words) -> tuple[bytes, np.ndarray]:
    """The words with one space after each, and where each begins there (with the end of all)."""
    sizes = words.ends - words.starts
    at = np.concatenate([[0], np.cumsum(sizes + 1)])
    out = np.full(at[-1], 32, np.uint8)
    inner = np.ones(at[-1], bool)
    inner[at[1:] - 1] = False
    inside = np.zeros(len(words.data) + 1, np.int8)
    inside[words.starts] += 1
    inside[words.ends] -= 1
    out[inner] = words.data[np.cumsum(inside[:-1]).astype(bool)]
    return out.tobytes(), at


class Units(NamedTuple):
    """The shared suffixes of a piece: runs of words with their windows, equal ones once, and where they stand."""

    texts: list[bytes]
    key: np.ndarray  # digest that deals the unit
    windows: np.ndarray
    least: np.ndarray
    most: np.ndarray
    unit: np.ndarray  # by occurrence, from here on
    chunk: np.ndarray
    row: np.ndarray
    begin: np.ndarray


def _units(texts: pa.Array, scopes: pa.Array | None, ids: np.ndarray, found: list[tuple], window: int, groups: int) -> tuple[Anchors, Units]:
    """found: (bucket, bits, heavy) of the piece's prefixes."""
    a = _anchors(texts, scopes, window)
    shared, heavy = np.zeros(len(a.digests), bool), np.zeros(len(a.digests), bool)
    cuts = np.searchsorted(_deal(a.digests, groups), np.arange(groups + 1))
    for bucket, bits, large in found:
        x, y = cuts[bucket], cuts[bucket + 1]
        shared[x:y] = np.unpackbits(np.frombuffer(bits, np.uint8))[: y - x]
        if large is not None:
            heavy[x:y] = np.unpackbits(np.frombuffer(large, np.uint8))[: y - x]
    on = np.flatnonzero(shared[a.node])
    times = np.where(heavy[a.node[on]], a.end[on] - a.begin[on] - window + 1, 1)  # a lengthened prefix: each window by itself
    split = np.repeat(times > 1, times) | np.repeat(heavy[a.node[on]], times)
    on = np.repeat(on, times)
    shift = np.arange(len(on)) - np.repeat(np.cumsum(times) - times, times)
    begin = a.begin[on] + np.where(split, shift, 0)
    end = np.where(split, begin + window, a.end[on])
    chunk, row, key = a.chunk[on], a.row[on], a.digests[a.node[on]].copy()
    known: dict[bytes, int] = {}
    unit: list[int] = []
    marks = None if scopes is None else [x.to_bytes(8, "little", signed=True) for x in scopes.to_pylist()]
    edges = np.searchsorted(chunk, np.arange(len(a.chunks) + 1))
    number = 0
    for _, _, data, off in text_chunks(texts, TOGETHER):
        x, y = edges[number], edges[number + 1]
        number += 1
        if x == y:
            continue
        whole, at = _spaced(Words(data, off))
        spans = zip(at[begin[x:y]].tolist(), (at[end[x:y]] - 1).tolist(), strict=True)
        if marks is None:
            unit += [known.setdefault(whole[p:q], len(known)) for p, q in spans]
        else:
            unit += [known.setdefault(marks[r] + whole[p:q], len(known)) for (p, q), r in zip(spans, row[x:y].tolist(), strict=True)]
    at = np.array(unit, np.int64)
    n = len(known)
    least, most = np.full(n, _LAST), np.full(n, np.iinfo(np.int64).min)
    np.minimum.at(least, at, ids[row])
    np.maximum.at(most, at, ids[row])
    windows, own = np.zeros(n, np.int64), np.zeros(n, np.uint64)
    windows[at] = end - begin - window + 1
    own[at] = key
    out = list(known)
    if split.any():
        for u in np.unique(at[split]).tolist():
            own[u] = xxhash.xxh64_intdigest(out[u])
    return a, Units(out, own, windows, least, most, at, chunk, row, begin)


def _sent(units: Units, place: tuple[int, int, int], scoped: bool, groups: int) -> list[tuple]:
    bucket = _deal(units.key, groups)
    by = np.argsort(bucket, kind="stable")
    cuts = np.searchsorted(bucket[by], np.arange(groups + 1))
    sub = (mix(units.key) & np.uint64(255)).astype(np.uint8)
    rows = []
    for g in np.flatnonzero(np.diff(cuts)).tolist():
        mine = by[cuts[g] : cuts[g + 1]]
        texts = [units.texts[u] for u in mine.tolist()]
        scopes = b"".join(t[:8] for t in texts) if scoped else None
        words = b"\n".join(t[8:] for t in texts) if scoped else b"\n".join(texts)
        rows.append((g, *place, units.least[mine].astype("<i8").tobytes(), np.packbits(units.most[mine] > units.least[mine]).tobytes(), sub[mine].tobytes(), scopes, words + b"\n"))
    return rows


def _ranked(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Ranks of pairs, in their order."""
    pairs = pa.array(a.astype(np.int64) * (int(b.max(initial=0)) + 1) + b).dictionary_encode()
    order = np.argsort(pairs.dictionary.to_numpy())
    rank = np.empty(len(order), np.int32)
    rank[order] = np.arange(len(order), dtype=np.int32)
    return rank[pairs.indices.to_numpy()]


def deep_nodes(texts: list[bytes], scopes: np.ndarray | None, ids: np.ndarray, several: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The tree of all windows of some runs of words, cut at the window length.

    texts: runs of words with one space between two.  Returns for each window, run by run: the number of its run, the
    smallest id below its node, and whether several ids are there.
    """
    data = np.frombuffer(b"\n".join(texts) + b"\n", np.uint8).copy()
    breaks = np.flatnonzero(data == 10)
    data[breaks] = 32
    gaps = np.flatnonzero(data == 32)
    offsets = np.concatenate([[0], gaps + 1])
    words = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(gaps), [None, pa.py_buffer(offsets.astype(np.int64)), pa.py_buffer(data)]).dictionary_encode()
    order = pc.sort_indices(words.dictionary).to_numpy()
    rank = np.empty(len(order), np.int32)
    rank[order] = np.arange(len(order), dtype=np.int32)
    level = rank[words.indices.to_numpy()]
    ends = np.searchsorted(gaps, breaks) + 1
    begins = np.concatenate([[0], ends[:-1]])
    if scopes is not None:
        level = _ranked(np.repeat(np.unique(scopes, return_inverse=True)[1], ends - begins), level)
    depth = 1
    while 2 * depth <= window:
        level = _ranked(level, np.append(level[depth:], np.zeros(min(depth, len(level)), np.int32)))
        depth *= 2
    count = ends - begins - window + 1
    run = np.repeat(np.arange(len(count)), count)
    at = np.repeat(begins - (np.cumsum(count) - count), count) + np.arange(len(run))
    leaf = _ranked(level[at], level[at + window - depth])
    order = np.argsort(leaf, kind="stable")  # the suffixes in the order of their words
    new = np.ones(len(order), bool)
    new[1:] = leaf[order][1:] != leaf[order][:-1]  # neighbours that part before the window ends
    head = np.flatnonzero(new)
    sizes = np.diff(np.append(head, len(order)))
    below = ids[run][order]
    low = np.minimum.reduceat(below, head)
    many = (np.maximum.reduceat(below, head) > low) | np.logical_or.reduceat(several[run][order], head)
    least, more = np.empty(len(order), np.int64), np.empty(len(order), bool)
    least[order], more[order] = np.repeat(low, sizes), np.repeat(many, sizes)
    return run, least, more


def _trees(window: int, least_only: bool) -> Callable[[pa.Table], pa.Table]:
    """For a group's units: bits of the windows below a deep node (least_only: with a smaller doc_id below it)."""

    def judge(table: pa.Table) -> pa.Table:
        if not table.num_rows:
            return _table([], _DEEP)
        cols = {c: table.column(c).to_pylist() for c in ("ids", "several", "sub", "scopes", "words")}
        sizes = [len(x) for x in cols["sub"]]
        ids = np.frombuffer(b"".join(cols["ids"]), "<i8")
        several = np.concatenate([np.unpackbits(np.frombuffer(x, np.uint8))[:n] for x, n in zip(cols["several"], sizes, strict=True)]).astype(bool)
        sub = np.frombuffer(b"".join(cols["sub"]), np.uint8)
        scopes = None if cols["scopes"][0] is None else np.frombuffer(b"".join(cols["scopes"]), "<i8")
        total = sum(map(len, cols["words"]))
        texts = [t for x in cols.pop("words") for t in x[:-1].split(b"\n")]
        parts = min(256, total // TREE + 1)
        tree = sub.astype(np.int64) * parts >> 8
        windows = np.array([t.count(b" ") for t in texts], np.int64) + 2 - window
        first = np.cumsum(windows) - windows
        flags = np.zeros(int(windows.sum()), bool)
        for k in range(parts):
            mine = np.flatnonzero(tree == k)
            if not len(mine):
                continue
            run, least, more = deep_nodes([texts[u] for u in mine.tolist()], None if scopes is None else scopes[mine], ids[mine], several[mine], window)
            at = first[mine][run] + np.arange(len(run)) - np.repeat(np.cumsum(windows[mine]) - windows[mine], windows[mine])
            flags[at] = least < ids[mine][run] if least_only else more
        edges = np.concatenate([first, [len(flags)]])[np.concatenate([[0], np.cumsum(sizes)])].tolist()
        rows = []
        for k, place in enumerate(zip(*(table.column(x).to_pylist() for x in ("chunk", "start", "end", "bucket")), strict=True)):
            own = flags[edges[k] : edges[k + 1]]
            if own.any():
                rows.append((*place, np.packbits(own).tobytes()))
        return _table(rows, _DEEP)

    return judge


#: Groups: at least so many, and one for each so many bytes of input.
LEAST_GROUPS = 32
BYTES_PER_GROUP = 32 << 20


def groups_for(docs: DataFrame) -> int:
    """Groups by the optimiser's size of the input."""
    size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(LEAST_GROUPS, min(size, 1 << 50) // BYTES_PER_GROUP)


def _numbered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Adds the chunk and the place in it.  The text is the first column; chunks hold about PIECE bytes."""
    task = TaskContext.get().partitionId() << 32
    for batch in batches:
        for i, j, _, _ in text_chunks(batch.column(0), PIECE):
            yield pa.RecordBatch.from_arrays([pa.array(np.full(j - i, task, np.int64)), pa.array(np.arange(j - i, dtype=np.int32)), *batch.slice(i, j - i).columns], names=["chunk", "seq", *batch.schema.names])
            task += 1


def scan_repeats(docs: DataFrame, doc_id: str, text: str, finish: Callable, schema: str, window: int = WINDOW, scope: str | None = None, least_stays: bool = True, heavy: int = HEAVY) -> DataFrame:
    """Applies ``finish(rows, words, removed)`` to chunks of rows, where removed flags each word under a repeat.

    least_stays: a repeat counts in all documents but that with the smallest doc_id; else in all.
    scope: a column; only documents with the same value there are held against each other.
    """
    cols = docs.columns
    marked = [F.coalesce(F.col(f"`{doc_id}`").cast("long"), F.lit(int(_LAST))).alias("__id"), *([F.xxhash64(F.col(f"`{scope}`")).alias("__scope")] if scope else [])]
    base = docs.select(F.col(f"`{text}`").alias("__text"), *marked, *(F.col(f"`{c}`").alias(f"c{k}") for k, c in enumerate(cols) if c != text))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in base.schema.fields)
    groups = groups_for(docs)
    rows = written(base.mapInArrow(_numbered, f"chunk long, seq int, {kinds}"), "pieces", compression="zstd")
    columns = ["__text" if c == text else f"c{k}" for k, c in enumerate(cols)]

    def send_prefixes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for x, y in _pieces(batch):
                a = _anchors(batch.column(2).slice(x, y - x), batch.column(3).slice(x, y - x) if scope else None, window)
                cuts = np.searchsorted(_deal(a.digests, groups), np.arange(groups + 1))
                low = a.digests.astype("<u8").view(np.uint8).reshape(-1, 8)[:, 2:]
                start = batch.column(1)[x].as_py()
                place = (batch.column(0)[x].as_py(), start, start + y - x)
                many = np.minimum(a.rows, 65_535).astype("<u2")
                sent = [(g, *place, low[cuts[g] : cuts[g + 1]].tobytes(), many[cuts[g] : cuts[g + 1]].tobytes()) for g in np.flatnonzero(np.diff(cuts)).tolist()]
                yield from _table(sent, _PREFIXES).to_batches()

    def opened(left: pa.Table, right: pa.Table) -> Iterator[tuple[pa.RecordBatch, tuple[int, int, int], list[tuple], list[tuple]]]:
        """The rows of a chunk in their order, cut at its pieces, with what was found for each."""
        left = left.take(pc.sort_indices(left.column("seq"))).combine_chunks()
        chunk = left.column("chunk")[0].as_py()
        found: dict[tuple[int, int], tuple[list, list]] = {}
        for s, e, b, bits, large, kind in zip(*(right.column(c).to_pylist() for c in ("start", "end", "bucket", "bits", "heavy", "kind")), strict=True):
            found.setdefault((s, e), ([], []))[kind].append((b, bits, large))
        at = 0
        for s, e in [*sorted(found), (left.num_rows, left.num_rows)]:
            for x, y in ((at, s), (s, e)):
                if x < y:
                    batch = left.slice(x, y - x).combine_chunks().to_batches()[0]
                    yield batch, (chunk, x, y), *(found.get((x, y), ([], [])))
            at = e

    def piece(batch: pa.RecordBatch, prefixes: list[tuple]) -> tuple[np.ndarray, Anchors, Units]:
        ids = batch.column("__id").to_numpy()
        return ids, *_units(batch.column("__text"), batch.column("__scope") if scope else None, ids, prefixes, window, groups)

    def send_units(left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        for batch, place, prefixes, _ in opened(left, right) if right.num_rows else ():
            if prefixes:
                out += _sent(piece(batch, prefixes)[2], place, scope is not None, groups)
        return _table(out, _UNITS)

    def end(left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        for batch, _, prefixes, deep in opened(left, right):
            chunk, row, start = (np.zeros(0, np.int64),) * 3
            if prefixes:
                ids, _, u = piece(batch, prefixes)
                first = np.cumsum(u.windows) - u.windows
                flags = np.zeros(int(u.windows.sum()), bool)
                bucket = _deal(u.key, groups)
                by = np.argsort(bucket, kind="stable")
                cuts = np.searchsorted(bucket[by], np.arange(groups + 1))
                for b, bits, _ in deep:
                    mine = by[cuts[b] : cuts[b + 1]]
                    n = u.windows[mine]
                    at = np.repeat(first[mine] - (np.cumsum(n) - n), n) + np.arange(n.sum())
                    flags[at] = np.unpackbits(np.frombuffer(bits, np.uint8))[: len(at)]
                n = u.windows[u.unit]
                each = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                hit = flags[np.repeat(first[u.unit], n) + each]
                if least_stays:
                    hit |= np.repeat(ids[u.row] > u.least[u.unit], n)
                chunk, start = np.repeat(u.chunk, n)[hit], (np.repeat(u.begin, n) + each)[hit]
            own = batch.select(columns)
            edges = None
            for number, (i, j, data, off) in enumerate(text_chunks(batch.column("__text"), TOGETHER)):
                words = Words(data, off)
                removed = np.zeros(len(words.starts) + 1, np.int64)
                if len(chunk):
                    edges = np.searchsorted(chunk, np.arange(chunk[-1] + 2)) if edges is None else edges
                    mine = start[edges[number] : edges[number + 1]] if number + 1 < len(edges) else start[:0]
                    removed[mine] += 1
                    removed[mine + window] -= 1
                out.append(finish(own.slice(i, j - i), words, np.cumsum(removed)[:-1] > 0))
        return pa.Table.from_batches(out)

    sent = rows.select("chunk", "seq", "__text", *(["__scope"] if scope else [])).mapInArrow(send_prefixes, _PREFIXES)
    shared = written(sent.groupBy("bucket").applyInArrow(_shared(heavy), _SHARED), "prefixes").withColumn("kind", F.lit(0))
    dealt = rows.groupBy("chunk")
    units = dealt.cogroup(shared.groupBy("chunk")).applyInArrow(send_units, _UNITS)
    deep = units.groupBy("bucket").applyInArrow(_trees(window, least_stays), _DEEP).select("*", F.lit(None).cast("binary").alias("heavy"), F.lit(1).alias("kind"))
    return dealt.cogroup(shared.unionByName(deep).groupBy("chunk")).applyInArrow(end, schema)


def report(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_removed and the SHA-256 of the words that stay."""

    def finish(rows: pa.RecordBatch, words: Words, removed: np.ndarray) -> pa.RecordBatch:
        n = np.diff(words.first)
        total = np.concatenate([[0], np.cumsum(removed)])[words.first]
        whole, hashes = words.data.tobytes(), []
        for a, b, x, y, gone in zip(words.offsets[:-1].tolist(), words.offsets[1:].tolist(), words.first[:-1].tolist(), words.first[1:].tolist(), np.diff(total).tolist(), strict=True):
            kept = whole[a:b].split()
            if gone:
                kept = [w for w, r in zip(kept, removed[x:y].tolist(), strict=True) if not r]
            hashes.append(hashlib.sha256(b" ".join(kept)).hexdigest())
        return pa.RecordBatch.from_arrays([rows.column(0), pa.array(n, pa.int64()), pa.array(np.diff(total), pa.int64()), pa.array(hashes)], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    narrow = docs.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), F.col(f"`{text}`").alias("text"))
    return scan_repeats(narrow, "doc_id", "text", finish, "doc_id long, n_words long, n_removed long, kept_sha256 string", window)


def cut_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", window: int = WINDOW) -> DataFrame:
    """docs with every word under a repeat cut out of the text; white space between kept words stays. All columns stay."""
    cols = docs.columns
    where = cols.index(text)

    def finish(rows: pa.RecordBatch, words: Words, removed: np.ndarray) -> pa.RecordBatch:
        whole, new = words.data.tobytes(), []
        old = rows.column(where)
        for r, (x, y, a, b) in enumerate(zip(words.first[:-1].tolist(), words.first[1:].tolist(), words.offsets[:-1].tolist(), words.offsets[1:].tolist(), strict=True)):
            gone = removed[x:y]
            if not gone.any():
                new.append(old[r].as_py())
                continue
            turn = np.flatnonzero(np.diff(np.concatenate([[False], ~gone, [False]]).astype(np.int8)))
            parts = [whole[words.starts[x + s] : (words.starts[x + e] if e < y - x else b)] for s, e in zip(turn[::2].tolist(), turn[1::2].tolist(), strict=True)]
            new.append((whole[a : words.starts[x]] + b"".join(parts)).decode("utf-8", "replace") if parts else "")
        return pa.RecordBatch.from_arrays([*rows.columns[:where], pa.array(new, old.type), *rows.columns[where + 1 :]], names=cols)

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)
    return scan_repeats(docs, doc_id, text, finish, schema, window)


def repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", window: int = WINDOW) -> DataFrame:
    """Maximal repeats: (doc_id, first_word, n_words, passage), one row for each run of covered words."""

    def finish(rows: pa.RecordBatch, words: Words, removed: np.ndarray) -> pa.RecordBatch:
        whole, out = words.data.tobytes(), []
        for r, (x, y) in enumerate(zip(words.first[:-1].tolist(), words.first[1:].tolist(), strict=True)):
            turn = np.flatnonzero(np.diff(np.concatenate([[False], removed[x:y], [False]]).astype(np.int8)))
            out += [(r, s, e - s, whole[words.starts[x + s] : words.ends[x + e - 1]].decode("utf-8", "replace")) for s, e in zip(turn[::2].tolist(), turn[1::2].tolist(), strict=True)]
        rows_, *cols_ = zip(*out, strict=True) if out else [[]] * 4
        return pa.RecordBatch.from_arrays([rows.column(0).take(pa.array(rows_, pa.int64())), *(pa.array(c, k) for c, k in zip(cols_, (pa.int64(), pa.int64(), pa.string()), strict=True))], names=["doc_id", "first_word", "n_words", "passage"])

    narrow = docs.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), F.col(f"`{text}`").alias("text"))
    return scan_repeats(narrow, "doc_id", "text", finish, "doc_id long, first_word long, n_words long, passage string", window)
