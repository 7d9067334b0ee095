"""Assignment of items to centroids: exhaustive in three forms, and over shortlists.

Ties: the item's current cluster if it is among the closest, else the lowest cluster_id.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from bandwagon.functions.distance import mismatch
from bandwagon.functions.hashing import md5_long
from bandwagon.operators.cells import cells_of, lists_of_cells, unpacked
from bandwagon.sources.tables import fits_broadcast

Distance = Callable[[Column, Column], Column]

#: Largest broadcast of centroids: clusters x attributes x 8 bytes for codes, 64 for strings.
BROADCAST_BYTES = 64 << 20
#: Largest broadcast of open buckets: 8 bytes a key and 4 a cluster in it.
INDEX_BYTES = 64 << 20
#: Pairs of items and clusters whose distances a kernel works out together, times attributes.
CELLS = 8 << 20
#: From so many modes on the full search looks at matching pairs only, if they are few.
MANY_MODES = 512
#: Values of items that are looked up there at once: their pairs stay near the processor.
PAIR_ROWS = 1 << 15


def _best(rows: DataFrame, current: bool) -> DataFrame:
    """item_id, cluster_id, distance from (item_id, cluster_id, distance[, old])."""
    order = [F.col("distance"), *([(F.col("cluster_id") != F.col("old")).cast("int").alias("other")] if current else []), F.col("cluster_id")]
    best = rows.groupBy("item_id").agg(F.min(F.struct(*order)).alias("x"))
    return best.select("item_id", "x.cluster_id", "x.distance")


def assign_cross(items: DataFrame, centroids: DataFrame, labels: DataFrame | None = None, distance: Distance = mismatch) -> DataFrame:
    """Every item with every centroid, as a plan: the baseline in its plainest form."""
    rows = items.select("item_id", "tokens").crossJoin(centroids.select("cluster_id", "mode"))
    rows = rows.select("item_id", "cluster_id", distance(F.col("tokens"), F.col("mode")).alias("distance"))
    if labels is None:
        return _best(rows, False)
    return _best(rows.join(labels.select("item_id", F.col("cluster_id").alias("old")), "item_id"), True)


def _codes(column: pa.Array, known: dict) -> np.ndarray:
    """items x attributes codes; longs and packed cells stay, strings are numbered by ``known`` (others get -1: they match no centroid)."""
    if pa.types.is_binary(column.type):
        return cells_of(column)
    values = column.flatten()
    n = len(column)
    if pa.types.is_integer(values.type):
        out = values.fill_null(np.iinfo(np.int64).min).to_numpy().astype(np.int64)
    else:
        encoded = values.dictionary_encode()
        table = np.array([known.get(w, -1) for w in encoded.dictionary.to_pylist()] + [known.get(None, -2)], np.int64)
        index = encoded.indices.fill_null(len(encoded.dictionary)).to_numpy()
        out = table[index]
    return out.reshape(n, -1) if n else np.zeros((0, 0), np.int64)


# What the size checks ask of modes and of open buckets; written frames may have observed it.


def mode_size(integers: bool = False) -> dict[str, Column]:
    size = {"n": F.max(F.size("mode")), "k": F.count(F.lit(1))}
    return size | ({"low": F.min(F.array_min("mode")), "high": F.max(F.array_max("mode")), "gaps": F.max(F.exists("mode", lambda x: x.isNull()))} if integers else {})


def _fits_int(width: dict) -> bool:
    """Whether integer modes have no null and no value beyond 32 bits, so that half the bytes hold them."""
    return width.get("low") is not None and not width["gaps"] and width["low"] >= np.iinfo(np.int32).min and width["high"] <= np.iinfo(np.int32).max


def open_size() -> dict[str, Column]:
    return {"n": F.count(F.lit(1)), "c": F.sum(F.size("clusters"))}


class HeldModes:
    """Modes of integers under 32 bits on the driver, 4 bytes a cell and BROADCAST_BYTES in all at most; what changes in a pass is put into them."""

    def __init__(self, ids: np.ndarray, codes: np.ndarray, spark: SparkSession) -> None:
        self.ids, self.codes, self.spark = ids, codes, spark
        self.shared = spark.sparkContext.broadcast((ids, codes, {}))

    @staticmethod
    def of(modes: DataFrame) -> HeldModes | None:
        shared = _shared_modes(modes)
        if shared is None or shared.value[1].dtype != np.int32:
            return None
        return HeldModes(*shared.value[:2], modes.sparkSession)

    def renewed(self, new: DataFrame) -> HeldModes | None:
        """With the new modes of some clusters; None where these don't fit 32 bits."""
        table = new.toArrow()  # no more than the modes themselves
        if "cells" in new.columns:  # raw
            ids, cells = (np.frombuffer(b"".join(table.column(x).to_pylist()), "<i4") for x in ("clusters", "cells"))
            codes = self.codes.copy()
            codes[np.searchsorted(self.ids, ids)] = cells.reshape(len(ids), -1) if len(ids) else codes[:0]
            return HeldModes(self.ids, codes, self.spark)
        column = table.column("mode").combine_chunks()
        values = column.flatten()
        cells = values.fill_null(0).to_numpy().reshape(len(column), self.codes.shape[1])
        if values.null_count or len(cells) and (cells.min() < np.iinfo(np.int32).min or cells.max() > np.iinfo(np.int32).max):
            return None
        codes = self.codes.copy()
        if len(cells):
            codes[np.searchsorted(self.ids, table.column("cluster_id").to_numpy())] = cells
        return HeldModes(self.ids, codes, self.spark)

    def frame(self) -> DataFrame:
        """cluster_id, mode; made from a broadcast, so no rows go through a local relation."""
        shared, k = self.shared, len(self.ids)
        parts = int(self.spark.conf.get("spark.sql.shuffle.partitions"))

        def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, codes, _ = shared.value
            for batch in batches:
                at = batch.column(0).to_numpy()
                yield pa.RecordBatch.from_arrays([pa.array(ids[at], pa.int32()), lists_of_cells(codes[at])], names=["cluster_id", "mode"])

        return self.spark.range(0, k, 1, parts).mapInArrow(rows, "cluster_id int, mode array<bigint>")

    def forget(self) -> None:
        self.shared.destroy()


def _shared_modes(centroids: DataFrame | HeldModes) -> Broadcast | None:
    """(ids, codes, known values) of the modes as a broadcast; None beyond BROADCAST_BYTES."""
    if isinstance(centroids, HeldModes):
        return centroids.shared
    integers = centroids.schema["mode"].dataType.elementType.typeName() in ("long", "integer")
    width = getattr(centroids, "_observed", None) or centroids.agg(*(c.alias(x) for x, c in mode_size(integers).items())).first().asDict()
    cell = 8 if integers else 64  # bytes, at most
    cells = width["k"] * max(width["n"] or 0, 1)
    half = integers and _fits_int(width)
    if not cells or cells * (4 if half else cell) > BROADCAST_BYTES:
        return None
    mode = F.col("mode").cast("array<int>").alias("mode") if half else "mode"
    table = centroids.select("cluster_id", mode).toArrow().sort_by("cluster_id")  # bounded by the check above
    column = table.column("mode").combine_chunks()
    words = [] if pa.types.is_integer(column.type.value_type) else list(dict.fromkeys(column.flatten().to_pylist()))
    known = {w: i for i, w in enumerate(words)}
    codes = column.flatten().to_numpy().reshape(len(column), -1) if half else _codes(column, known)
    return centroids.sparkSession.sparkContext.broadcast((table.column("cluster_id").to_numpy(), codes, known))


#: What this process has made of the last broadcast modes, for the tasks that follow in the same worker.
_loaded: dict[int, list] = {}


class _ByValue(list):
    """What _by_value has found of each attribute; the rows of all attributes in one array, and where each value of a narrow range begins there."""

    def __init__(self, columns: list[tuple]) -> None:
        k = len(columns[0][2]) if columns else 0
        self.rows = np.concatenate([order for _, _, order in columns]) if columns else np.zeros(0, np.int32)
        super().__init__((values, starts, self.rows[j * k : j * k + k]) for j, (values, starts, _) in enumerate(columns))
        self.narrow = all(isinstance(values, int) for values, _, _ in self) and k * len(self) < 1 << 31
        if self.narrow:
            self.low = np.array([values for values, _, _ in self], np.int64)
            self.small = bool((abs(self.low) < 1 << 30).all())
            self.low = self.low.astype(np.int32) if self.small else self.low
            self.span = np.array([len(starts) - 1 for _, starts, _ in self], np.uint32)
            self.base = (np.cumsum(self.span + 1, dtype=np.int64) - self.span - 1).astype(np.int32)
            self.starts = np.concatenate([starts + np.int32(j * k) for j, (_, starts, _) in enumerate(self)]) if columns else np.zeros(0, np.int32)

    def met(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of each code, where its rows begin in ``rows`` and how many there are."""
        if self.narrow and codes.dtype == np.int32 and self.small:
            place = codes - self.low  # what wraps is beyond any span
            there = place.view(np.uint32) < self.span
            place += self.base
            place *= there
            low = self.starts[place]
            place += 1
            size = self.starts[place]
            size -= low
            size *= there
            return low, size
        if self.narrow:
            place = codes - self.low.astype(np.int64)
            there = (place >= 0) & (place < self.span)
            place = np.where(there, place + self.base, 0)
            low = self.starts[place]
            return low, (self.starts[place + 1] - low) * there
        low, size = np.zeros(codes.shape, np.int64), np.zeros(codes.shape, np.int32)
        for j, by in enumerate(self):
            low[:, j], size[:, j] = _met(by, codes[:, j])
            low[:, j] += j * len(by[2])
        return low, size


def _indexed(number: int, modes: np.ndarray) -> _ByValue:
    if number not in _loaded:
        _loaded.clear()
        _loaded[number] = _ByValue([_by_value(modes[:, j]) for j in range(modes.shape[1])])
    return _loaded[number]


def assign_exhaustive(items: DataFrame, centroids: DataFrame, labels: DataFrame | None = None, dense: bool = False) -> DataFrame:
    """Mismatch argmin over all modes: a vectorised kernel per Arrow batch against broadcast modes, without a shuffle.

    The kernel looks values up and adds matches; with ``dense`` it makes all items x clusters x attributes
    comparisons, which is the baseline as it is usually run.  The modes' size is checked; beyond the limit the
    postings form is used, which joins instead.
    """
    shared = _shared_modes(centroids)
    if shared is None:
        return assign_by_postings(unpacked(items), centroids, labels)
    data = items.select("item_id", "tokens")
    if labels is not None:
        data = data.join(labels.select("item_id", F.col("cluster_id").alias("old")).hint("shuffle_hash"), "item_id")
    number = shared._jbroadcast.id()

    def nearest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, modes, known = shared.value
        m = modes.shape[1]
        by_attribute = [] if dense else _indexed(number, modes)
        for batch in batches:
            codes = _codes(batch.column(1), known)
            old = batch.column(2).to_numpy() if batch.num_columns > 2 else None
            best = np.zeros(len(codes), np.int64)
            hits = np.zeros(len(codes), np.int64)
            step = max(1, (4 << 20) // max(1, len(ids)))
            few = None if dense or len(ids) < MANY_MODES else _few_matches(codes, by_attribute, len(ids), None if old is None else np.searchsorted(ids, old))
            if few is not None:
                best, hits = few
            for at in range(0, len(codes) if few is None else 0, step):
                part = codes[at : at + step]
                count = np.zeros((len(part), len(ids)), np.int16 if m < 30_000 else np.int32)
                for j in range(m if dense else 0):
                    count += part[:, j, None] == modes[None, :, j]
                for j in range(0 if dense else m):  # equal values only: the modes with this value get one more match
                    order = by_attribute[j][-1]
                    a, sizes = _met(by_attribute[j], part[:, j])
                    ok = np.flatnonzero(sizes)
                    if not len(ok):
                        continue
                    a, sizes = a[ok], sizes[ok]
                    row = np.repeat(ok, sizes)
                    take = np.arange(sizes.sum()) + np.repeat(a - np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes)
                    count[row, order[take]] += 1
                top = count.max(1)
                first = count.argmax(1)  # lowest id among the best
                if old is not None:
                    own = np.searchsorted(ids, old[at : at + step])
                    keep = count[np.arange(len(part)), own] == top
                    first = np.where(keep, own, first)
                best[at : at + step], hits[at : at + step] = first, top
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids[best], pa.int32()), pa.array(m - hits, pa.int32())], names=["item_id", "cluster_id", "distance"])

    return data.mapInArrow(nearest, "item_id long, cluster_id int, distance int")


def _few_matches(codes: np.ndarray, by_attribute: list, k: int, own: np.ndarray | None) -> tuple[np.ndarray, np.ndarray] | None:
    """Best mode and matches of each row, from the pairs that match at all; None where these are no small share of all pairs."""
    n, m = codes.shape
    by = by_attribute if isinstance(by_attribute, _ByValue) else _ByValue(by_attribute)
    best, hits = np.zeros(n, np.int64) if own is None else own.copy(), np.zeros(n, np.int64)
    step = max(1, min(PAIR_ROWS // max(1, m), (1 << 31) // k - 1))
    for x in range(0, n, step):
        low, size = by.met(codes[x : x + step])
        each = size.sum(1, dtype=np.int64)
        total = int(each.sum())
        if 16 * total > len(each) * k:
            return None
        if not total:
            continue
        size, low = size.ravel(), low.ravel()
        some = np.flatnonzero(size)
        size, low = size[some], low[some]
        take = np.ones(total, low.dtype)  # steps of one, and between two runs of rows the way to the next
        take[0] = low[0]
        take[np.cumsum(size)[:-1]] = low[1:] - low[:-1] - size[:-1] + 1
        keys = by.rows[np.cumsum(take, out=take)]
        keys += np.repeat((np.arange(len(each)) * k).astype(np.int32), each)
        keys.sort()
        left = each > 0
        same = keys[1:][keys[1:] == keys[:-1]]
        if len(same):  # modes that match twice at least
            head = np.flatnonzero(np.concatenate([[True], same[1:] != same[:-1]]))
            count, kinds = np.diff(np.append(head, len(same))) + 1, same[head]
            row = kinds // np.int32(k)
            mode = (kinds - row * np.int32(k)).astype(np.int64)
            new = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
            top = np.maximum.reduceat((count * 2 + (0 if own is None else mode == own[x : x + step][row])) * k + (k - 1 - mode), new)
            row = row[new]
            best[x + row], hits[x + row] = k - 1 - top % k, top // k // 2
            left[row] = False
        row = np.flatnonzero(left)
        if len(row):  # the others match once: the own mode or the lowest one
            mode = keys[(np.cumsum(each) - each)[row]] - row * k
            if own is not None:
                mine = (row * k + own[x + row]).astype(np.int32)
                mode = np.where(keys[np.minimum(np.searchsorted(keys, mine), total - 1)] == mine, own[x + row], mode)
            best[x + row], hits[x + row] = mode, 1
    return best, hits


def _by_value(column: np.ndarray) -> tuple:
    """Where rows of each value begin in the order, and the order of rows by value; before them the lowest value, for a narrow range, or the sorted distinct values."""
    low, high = (int(column.min()), int(column.max())) if len(column) else (0, 0)
    if high - low < 1 << 16:
        place = (column - low).astype(np.uint16)
        starts = np.concatenate([[0], np.cumsum(np.bincount(place, minlength=high - low + 1))])
        return low, starts.astype(np.int32), np.argsort(place, kind="stable").astype(np.int32)
    order = np.argsort(column, kind="stable")
    values, starts = np.unique(column[order], return_index=True)
    return values, np.append(starts, len(column)).astype(np.int32), order.astype(np.int32)


def _met(by: tuple, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of each wanted value, where its rows begin in the order and how many there are."""
    values, starts, _ = by
    if isinstance(values, int):
        place = wanted - values
        there = (wanted >= values) & (place < len(starts) - 1)
        where = np.where(there, place, 0)
    else:
        where = np.minimum(np.searchsorted(values, wanted), len(values) - 1)
        there = values[where] == wanted
    low = starts[where]
    return low, np.where(there, starts[where + 1] - low, 0)


def assign_vectors(items: DataFrame, centroids: DataFrame, labels: DataFrame | None, gamma: float, distance: Distance) -> DataFrame:
    """Argmin over all centroids for vectors, or for structs of categories and vectors (mismatches + gamma * squared distance).

    A vectorised kernel against broadcast centroids; beyond BROADCAST_BYTES the cross join.
    """
    mixed = isinstance(centroids.schema["mode"].dataType, T.StructType)
    size = F.size("mode.cats") + F.size("mode.nums") if mixed else F.size("mode")
    cells = centroids.agg(F.sum(size).alias("n")).first().n
    if not cells or cells * 64 > BROADCAST_BYTES:
        return assign_cross(items, centroids, labels, distance)
    table = centroids.select("cluster_id", "mode").toArrow().sort_by("cluster_id")  # bounded by the check above
    column = table.column("mode").combine_chunks()
    cats = column.field("cats") if mixed else None
    known = {w: i for i, w in enumerate(dict.fromkeys(cats.flatten().to_pylist()))} if mixed else {}
    codes = _codes(cats, known) if mixed else None
    shared = items.sparkSession.sparkContext.broadcast((table.column("cluster_id").to_numpy(), codes, known, _matrix(column.field("nums") if mixed else column)))
    data = items.select("item_id", "tokens")
    if labels is not None:
        data = data.join(labels.select("item_id", F.col("cluster_id").alias("old")), "item_id")

    def nearest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, codes, known, centres = shared.value
        for batch in batches:
            tokens = batch.column(1)
            own, x = (_codes(tokens.field("cats"), known), _matrix(tokens.field("nums"))) if mixed else (None, _matrix(tokens))
            old = np.searchsorted(ids, batch.column(2).to_numpy()) if batch.num_columns > 2 else None
            best, low = np.zeros(len(x), np.int64), np.zeros(len(x))
            step = max(1, CELLS // max(1, centres.size))
            for at in range(0, len(x), step):
                d = ((x[at : at + step, None, :] - centres[None]) ** 2).sum(2)
                if mixed:
                    d = (own[at : at + step, None, :] != codes[None]).sum(2) + gamma * d
                first = d.argmin(1)
                rows = np.arange(len(d))
                if old is not None:
                    mine = old[at : at + step]
                    first = np.where(d[rows, mine] == d[rows, first], mine, first)
                best[at : at + step], low[at : at + step] = first, d[rows, first]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids[best], pa.int32()), pa.array(low)], names=["item_id", "cluster_id", "distance"])

    return data.mapInArrow(nearest, "item_id long, cluster_id int, distance double")


def _matrix(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    return flat.reshape(len(column), -1) if len(column) else np.zeros((0, 0))


def shared_sets(frame: DataFrame, by: str, column: str) -> Broadcast | None:
    """(ids, sizes, row and code of each member, codes of words) of sets as a broadcast; None beyond BROADCAST_BYTES."""
    size = frame.agg(F.sum(F.size(column)).alias("cells"), F.count(F.lit(1)).alias("n")).first()
    if not size.n or 64 * (size.cells or 0) + 16 * size.n > BROADCAST_BYTES:
        return None
    table = frame.select(by, column).toArrow().sort_by(by)  # bounded by the check above
    lists = table.column(column).combine_chunks()
    flat = lists.flatten().to_pylist()
    known = {w: i for i, w in enumerate(dict.fromkeys(flat))}
    sizes = lists.value_lengths().fill_null(0).to_numpy().astype(np.int64)
    rows = np.repeat(np.arange(len(sizes)), sizes)
    return frame.sparkSession.sparkContext.broadcast((table.column(by).to_numpy(), sizes, rows, np.array([known[w] for w in flat], np.int64), known))


def _indicators(rows: np.ndarray, codes: np.ndarray, low: int, high: int, width: int) -> np.ndarray:
    """A 0/1 matrix of rows low .. high - 1 (of sorted ``rows``); counts up to 2^24 are exact in it."""
    part = slice(*np.searchsorted(rows, (low, high)))
    out = np.zeros((high - low, max(width, 1)), np.float32)
    out[rows[part] - low, codes[part]] = 1
    return out


def assign_sets(items: DataFrame, centroids: DataFrame, labels: DataFrame | None = None) -> DataFrame | None:
    """Presence argmin over all centroids, |x| + |q| - 2 common, as products of 0/1 matrices against broadcast modes: no pair is a row.

    None where the modes are too large to broadcast.
    """
    shared = shared_sets(centroids, "cluster_id", "mode")
    if shared is None:
        return None
    data = items.select("item_id", "tokens")
    if labels is not None:
        data = data.join(labels.select("item_id", F.col("cluster_id").alias("old")), "item_id")

    def nearest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, q, mode_rows, mode_codes, known = shared.value
        k, width = len(ids), len(known)
        wide = max(1, CELLS // max(1, width))
        for batch in batches:
            lists, n = batch.column(1), batch.num_rows
            sizes = lists.value_lengths().fill_null(0).to_numpy().astype(np.int64)
            encoded = lists.flatten().dictionary_encode()
            codes = np.array([known.get(w, -1) for w in encoded.dictionary.to_pylist()] or [-1], np.int64)[encoded.indices.to_numpy()]
            rows = np.repeat(np.arange(n), sizes)[codes >= 0]
            codes = codes[codes >= 0]
            old = np.searchsorted(ids, batch.column(2).to_numpy()) if batch.num_columns > 2 else None
            best, low, own = np.zeros(n, np.int64), np.full(n, np.inf), np.full(n, np.inf)
            for a in range(0, k, wide):  # ascending ids, so the lowest of the best stays
                b = min(k, a + wide)
                modes = _indicators(mode_rows, mode_codes, a, b, width).T
                step = max(1, CELLS // max(b - a, width))
                for x in range(0, n, step):
                    y = min(n, x + step)
                    gain = _indicators(rows, codes, x, y, width) @ modes
                    gain *= -2
                    gain += q[a:b].astype(np.float32)
                    first = gain.argmin(1)
                    least = gain[np.arange(y - x), first]
                    better = least < low[x:y]
                    best[x:y], low[x:y] = np.where(better, a + first, best[x:y]), np.where(better, least, low[x:y])
                    if old is not None:
                        mine = np.flatnonzero((old[x:y] >= a) & (old[x:y] < b))
                        own[x + mine] = gain[mine, old[x:y][mine] - a]
            if old is not None:
                best = np.where(own == low, old, best)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids[best], pa.int32()), pa.array(sizes + low.astype(np.int64), pa.int32())], names=["item_id", "cluster_id", "distance"])

    return data.mapInArrow(nearest, "item_id long, cluster_id int, distance int")


def packed_sets(frame: DataFrame, by: str, column: str) -> Broadcast | None:
    """(ids, sizes, codes of the members, number of words) of sets as a broadcast, by id; None beyond BROADCAST_BYTES.

    Words become codes of four bytes where the sets are, so that the driver gets no words but the distinct ones.
    """
    size = frame.agg(F.sum(F.size(column)).alias("cells"), F.count(F.lit(1)).alias("n")).first()
    room = BROADCAST_BYTES - 4 * (size.cells or 0) - 16 * size.n
    if not size.n or room < 0:
        return None
    words = frame.select(F.explode(column).alias("w")).distinct().limit(room // 64 + 1).toArrow().column("w")  # bounded by the room that is left
    if 64 * len(words) > room:
        return None
    known = words.combine_chunks()

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(1)
            sizes = lists.value_lengths().fill_null(0).to_numpy().astype("<i4")
            codes = pc.index_in(lists.flatten(), value_set=known).to_numpy().astype("<i4")
            made = (batch.column(0).to_numpy().astype("<i8"), sizes, codes)
            yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in made], names=["ids", "sizes", "codes"])

    table = frame.select(F.col(by).cast("long"), column).mapInArrow(pack, "ids binary, sizes binary, codes binary").toArrow()  # bounded by the check above
    ids, sizes, codes = (np.frombuffer(b"".join(table.column(x).to_pylist()), kind) for x, kind in (("ids", "<i8"), ("sizes", "<i4"), ("codes", "<i4")))
    order = np.argsort(ids)
    first = (np.cumsum(sizes, dtype=np.int64) - sizes)[order]
    ids, sizes = ids[order], sizes[order]
    take = np.arange(len(codes)) + np.repeat(first - (np.cumsum(sizes, dtype=np.int64) - sizes), sizes)
    return frame.sparkSession.sparkContext.broadcast((ids, sizes, codes[take], len(known)))


def jaccard_sets(items: DataFrame, least: Fraction, digits: int) -> DataFrame | None:
    """left_id, right_id, jaccard (rounded) of all pairs of items from ``least`` on, by products of 0/1 matrices; None where the items are too large to broadcast.

    A pair is near if common * (p + q) - p * (x + y) isn't negative, for sizes x and y and least = p / q: the sizes are two more columns
    of the matrices, so the product alone tells it.  It is exact while these numbers stay under 2^24; 64-bit floats take over there.
    """
    shared = packed_sets(items, "item_id", "tokens")
    if shared is None:
        return None
    p, q, unit = least.numerator, least.denominator, 10**digits

    def near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, sizes, codes, words = shared.value
        bounds = np.concatenate([[0], np.cumsum(sizes, dtype=np.int64)])
        largest, gaps = int(sizes.max()), p == 0 or not sizes.all()
        kind = np.float32 if 2 * (p + q) * largest < 1 << 24 else np.float64
        step = max(1, min(2048, CELLS // (words + 2)))
        wide = max(1, min(CELLS // step, CELLS // (words + 2)))

        def matrix(which: np.ndarray, value: int, *columns: np.ndarray | int) -> np.ndarray:
            n = sizes[which].astype(np.int64)
            at = np.arange(n.sum()) + np.repeat(bounds[which] - (np.cumsum(n) - n), n)
            out = np.zeros((len(which), words + 2), kind)
            out[np.repeat(np.arange(len(which)), n), codes[at]] = value
            out[:, words], out[:, words + 1] = columns
            return out

        for batch in batches:
            mine = np.sort(np.searchsorted(ids, batch.column(0).to_numpy()))
            for x in range(0, len(mine), step):
                some = mine[x : x + step]
                left = matrix(some, p + q, -p * sizes[some], 1)
                for a in range(int(some[0]) + 1, len(ids), wide):
                    b = min(len(ids), a + wide)
                    product = left @ matrix(np.arange(a, b), 1, 1, -p * sizes[a:b]).T
                    u, v = np.divmod(np.flatnonzero(product >= 0), b - a)
                    later = some[u] < a + v
                    u, v = u[later], v[later]
                    both = sizes[some[u]].astype(np.int64) + sizes[a + v]
                    common = (product[u, v].astype(np.int64) + p * both) // (p + q)
                    if gaps:
                        u, v, both, common = (z[common > 0] for z in (u, v, both, common))
                    union = both - common
                    jaccard = (2 * unit * common + union) // (2 * union) / unit  # halves go up
                    yield pa.RecordBatch.from_arrays([pa.array(ids[some[u]]), pa.array(ids[a + v]), pa.array(jaccard)], names=["left_id", "right_id", "jaccard"])

    tasks = int(items.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return items.select("item_id").repartition(tasks, "item_id").mapInArrow(near, "left_id long, right_id long, jaccard double")


def assign_by_postings(items: DataFrame, centroids: DataFrame, labels: DataFrame | None = None) -> DataFrame:
    """The same result from an inverted index: items meet only modes with an equal value.

    Items without any match are at distance m from every cluster and go to the lowest id (or stay).
    """
    left = items.select("item_id", F.posexplode("tokens").alias("pos", "token"))
    right = centroids.select("cluster_id", F.posexplode("mode").alias("p", "value"))
    hits = left.join(right, (F.col("pos") == F.col("p")) & F.col("token").eqNullSafe(F.col("value"))).groupBy("item_id", "cluster_id").agg(F.count(F.lit(1)).cast("int").alias("hits"))
    lowest = centroids.agg(F.min("cluster_id").alias("lowest"))
    base = items.select("item_id", F.size("tokens").alias("m")).crossJoin(F.broadcast(lowest))
    if labels is not None:
        base = base.join(labels.select("item_id", F.col("cluster_id").alias("old")), "item_id")
        order = F.struct((-F.col("hits")).alias("h"), (F.col("cluster_id") != F.col("old")).cast("int").alias("other"), "cluster_id")
        best = hits.join(base.select("item_id", "old"), "item_id").groupBy("item_id").agg(F.min(order).alias("x"))
        fallback = F.col("old")
    else:
        best = hits.groupBy("item_id").agg(F.min(F.struct((-F.col("hits")).alias("h"), "cluster_id")).alias("x"))
        fallback = F.col("lowest")
    return base.join(best, "item_id", "left").select("item_id", F.coalesce("x.cluster_id", fallback).cast("int").alias("cluster_id"), (F.col("m") + F.coalesce("x.h", F.lit(0))).cast("int").alias("distance"))


def assign_pairs(items: DataFrame, pairs: DataFrame, labels: DataFrame, centroids: DataFrame, distance: Distance = mismatch) -> DataFrame:
    """Argmin over given (item_id, cluster_id) pairs; an item's own cluster is always among them.

    Returns item_id, cluster_id, distance, old and candidates (their number).  The items' side is joined once by
    item_id and the grouping keeps that partitioning; modes are broadcast when their written size allows.
    """
    own = labels.select("item_id", "cluster_id")
    every = pairs.select("item_id", "cluster_id").unionByName(own).groupBy("item_id").agg(F.collect_set("cluster_id").alias("candidates"))
    data = items.select("item_id", "tokens").join(every, "item_id").join(own.withColumnRenamed("cluster_id", "old"), "item_id")
    modes = centroids.select("cluster_id", "mode")
    if fits_broadcast(modes):
        modes = F.broadcast(modes)
    wide = data.select("item_id", "tokens", "old", F.explode("candidates").alias("cluster_id")).join(modes, "cluster_id")
    scored = wide.select("item_id", "old", "cluster_id", distance(F.col("tokens"), F.col("mode")).alias("distance"))
    order = F.struct("distance", (F.col("cluster_id") != F.col("old")).cast("int").alias("other"), "cluster_id")
    best = scored.groupBy("item_id").agg(F.min(order).alias("x"), F.first("old").alias("old"), F.count(F.lit(1)).cast("int").alias("candidates"))
    return best.select("item_id", "x.cluster_id", "x.distance", "old", "candidates")


def assign_listed(items: DataFrame, open_: DataFrame, labels: DataFrame, centroids: DataFrame) -> DataFrame | None:
    """Argmin over the shortlist of each item, in one narrow kernel: item_id, cluster_id, distance, old, candidates.

    items: item_id, tokens, keys; open_: key, clusters (written).  An item's shortlist is its own cluster and those of
    its open buckets.  Items and labels meet by item_id, where both lie already; nothing else is joined.  None where the
    modes or the open buckets are too large to broadcast.
    """
    size = getattr(open_, "_observed", None) or open_.agg(*(c.alias(x) for x, c in open_size().items())).first().asDict()
    if 8 * size["n"] + 4 * (size["c"] or 0) > INDEX_BYTES:
        return None
    shared = _shared_modes(centroids)
    if shared is None:
        return None
    ids = shared.value[0]
    table = open_.select("key", "clusters").toArrow().sort_by("key")  # bounded by the check above
    lists = table.column("clusters").combine_chunks()
    bounds = np.concatenate([[0], np.cumsum(lists.value_lengths().to_numpy())]).astype(np.int64)
    buckets = items.sparkSession.sparkContext.broadcast((table.column("key").to_numpy(), bounds, np.searchsorted(ids, lists.flatten().to_numpy()).astype(np.int32)))
    data = items.select("item_id", "tokens", "keys").join(labels.select("item_id", F.col("cluster_id").alias("old")).hint("shuffle_hash"), "item_id")

    def nearest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, modes, known = shared.value
        keys, bounds, clusters = buckets.value
        k, m = len(ids), modes.shape[1]
        for batch in batches:
            codes, n = _codes(batch.column(1), known), batch.num_rows
            old = np.searchsorted(ids, batch.column(3).to_numpy())
            own = batch.column(2)
            sizes = np.nan_to_num(own.value_lengths().to_numpy(zero_copy_only=False)).astype(np.int64)  # null: no bucket
            wanted = own.flatten().to_numpy()
            at = np.searchsorted(keys, wanted)
            hit = np.flatnonzero(keys[np.minimum(at, max(len(keys) - 1, 0))] == wanted) if len(keys) else np.zeros(0, np.int64)
            row, bucket = np.repeat(np.arange(n), sizes)[hit], at[hit]
            met = bounds[bucket + 1] - bounds[bucket]
            new, low, count = old.copy(), np.zeros(n, np.int64), np.zeros(n, np.int64)
            edges = np.searchsorted(row, np.arange(n + 1))
            load = np.concatenate([[0], np.cumsum(met)])[edges] + np.arange(n + 1)
            x = 0
            while x < n:  # items whose pairs fit together; at least one
                y = max(x + 1, int(np.searchsorted(load, load[x] + max(1, CELLS // max(m, 1)), side="right")) - 1)
                part = slice(edges[x], edges[y])
                many = met[part]
                take = np.arange(many.sum()) + np.repeat(bounds[bucket[part]] - (np.cumsum(many) - many), many)
                pairs = np.unique(np.concatenate([np.repeat(row[part], many) * k + clusters[take], np.arange(x, y) * k + old[x:y]]))
                who, cluster = pairs // k, pairs % k
                far = (codes[who] != modes[cluster]).sum(1)
                order = (2 * far + (cluster != old[who])) * k + cluster
                begin = np.searchsorted(who, np.arange(x, y))
                best = np.minimum.reduceat(order, begin)
                new[x:y], low[x:y], count[x:y] = best % k, best // k // 2, np.diff(np.append(begin, len(who)))
                x = y
            arrays = [batch.column(0), pa.array(ids[new], pa.int32()), pa.array(low, pa.int32()), pa.array(ids[old], pa.int32()), pa.array(count, pa.int32())]
            yield pa.RecordBatch.from_arrays(arrays, names=["item_id", "cluster_id", "distance", "old", "candidates"])

    return data.mapInArrow(nearest, "item_id long, cluster_id int, distance int, old int, candidates int")


def assign_lists(items: DataFrame, lists: DataFrame, labels: DataFrame, centroids: DataFrame, distance: Distance = mismatch) -> DataFrame:
    """The same as a plan, for any distance: lists of (item_id, found), the own cluster is added.

    Items and labels lie by item_id already; only lists may be shuffled.  Where the modes are too large to
    broadcast, items and candidates are shuffled by cluster.
    """
    data = items.select("item_id", "tokens").join(labels.select("item_id", F.col("cluster_id").alias("old")), "item_id").join(lists, "item_id", "left")
    every = F.array_union(F.coalesce("found", F.expr("cast(array() as array<int>)")), F.array("old"))
    modes = centroids.select("cluster_id", "mode")
    if fits_broadcast(modes):
        modes = F.broadcast(modes)
    wide = data.select("item_id", "tokens", "old", F.explode(every).alias("cluster_id")).join(modes, "cluster_id")
    scored = wide.select("item_id", "old", "cluster_id", distance(F.col("tokens"), F.col("mode")).alias("distance"))
    order = F.struct("distance", (F.col("cluster_id") != F.col("old")).cast("int").alias("other"), "cluster_id")
    best = scored.groupBy("item_id").agg(F.min(order).alias("x"), F.first("old").alias("old"), F.count(F.lit(1)).cast("int").alias("candidates"))
    return best.select("item_id", "x.cluster_id", "x.distance", "old", "candidates")


def random_pairs(labels: DataFrame, sizes: DataFrame, k: int, seed: int = 1) -> DataFrame:
    """As many clusters for each item as its shortlist has, drawn by hash: does the index beat chance?"""
    draw = F.transform(F.sequence(F.lit(1), F.col("n")), lambda i: (md5_long(F.concat_ws("/", F.lit(str(seed)), F.col("item_id").cast("string"), i.cast("string"))) % k).cast("int"))
    return labels.select("item_id").join(sizes.select("item_id", "n"), "item_id").select("item_id", F.explode(F.array_distinct(draw)).alias("cluster_id"))
