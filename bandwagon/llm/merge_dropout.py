"""SentencePiece encoding with seeded merge dropout, and lossless decoding.

Merges are processed from an agenda, best score first.  Each candidate is skipped with probability
``dropout``, drawn from the seed, the document and the place of the unit in it: every occurrence of every
unit has draws of its own, one key always gives the same segmentation, and all decode to the same bytes.

Instead of one draw a candidate, a draw says how many candidates are taken before the next one is skipped.
So a segmentation depends on the places of its skips on the agenda only, and is remembered by them: a tree
for each unit, whose root has no skip and whose children have one more.  What is remembered never changes a result.

Text is encoded as it is: no normalisation, no leading space is added.  A unit is a run of spaces with
the word after it, or a line break; no piece of the vocabulary crosses these borders.  Characters
without a piece, and the space mark itself, go as byte pieces.

Defined results: null and empty texts have no pieces; repeated rows get equal pieces; a null doc_id
has a key of its own; an empty table gives an empty table.
"""

from __future__ import annotations

import functools
import hashlib
import itertools
import re
import zlib
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator
from heapq import heapify, heappop, heappush
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame

MARK = "▁"
DROPOUT = 0.1
#: Segmentations that a worker remembers at most, and units it has seen once; then it begins anew.
REMEMBERED = 600_000
#: Longer units are segmented one by one.
SHORT = 48
#: Texts whose units are worked out together, in characters.
TOGETHER = 1 << 20

NONE = np.iinfo(np.int32).max
NEVER = np.int64(1 << 40)
#: A draw of so many taken candidates goes on with the next draw.
FURTHEST = 1 << 16
_SPREAD = 0x9E3779B97F4A7C15
_DEEPER = 0xD1B54A32D192ED03
_ALL = (1 << 64) - 1

_UNIT = re.compile(r"\n| *[^ \n]+| +")


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ x >> np.uint64(30)) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ x >> np.uint64(27)) * np.uint64(0x94D049BB133111EB)
    return x ^ x >> np.uint64(31)


def occurrence_keys(key: int, seed: int, n: int) -> np.ndarray:
    """Keys of the first n units of a document."""
    start = _mixed(np.array([(key + seed * _DEEPER) & _ALL], np.uint64))
    return _mixed(start + np.arange(n, dtype=np.uint64) * np.uint64(_SPREAD))


@functools.lru_cache(16)
def _reach(dropout: float) -> np.ndarray:
    """Ascending bounds of a 53-bit draw: as many as are above it are taken before the next skip."""
    out, x = [], 1.0
    while dropout > 0 and len(out) < FURTHEST and int((x := x * (1 - dropout)) * (1 << 53)):
        out.append(int(x * (1 << 53)))
    return np.array(out[::-1], np.int64)


def _taken(keys: np.ndarray, depth: int | np.ndarray, dropout: float) -> np.ndarray:
    """Candidates taken before the next skip, after depth skips."""
    if dropout <= 0:
        return np.full(len(keys), NEVER)
    reach = _reach(dropout)
    draw = _mixed(keys + np.asarray(depth, np.uint64) * np.uint64(_DEEPER)) >> np.uint64(11)
    return len(reach) - np.searchsorted(reach, draw.astype(np.int64), "right")


class Grown:
    """An array that grows by doubling."""

    def __init__(self, dtype: type):
        self.all, self.n = np.empty(1 << 12, dtype), 0

    def add(self, values: np.ndarray) -> None:
        n = self.n + len(values)
        if n > len(self.all):
            self.all = np.resize(self.all, max(n, 2 * len(self.all)))
        self.all[self.n : n] = values
        self.n = n


class Made(NamedTuple):
    """Segmentations of units: ids in one pool, place and size in it, and the number of candidates on the agenda."""

    pool: np.ndarray
    at: np.ndarray
    size: np.ndarray
    steps: np.ndarray


class Memory:
    """Remembered segmentations: a tree for each unit, as flat arrays by node."""

    def __init__(self) -> None:
        self.roots: dict[str, int] = {}
        self.once: set[str] = set()
        self.units: list[str] = []
        self.skips: list[tuple[int, ...]] = []
        self.pool = Grown(np.int32)  # ids of all nodes
        self.at, self.size = Grown(np.int64), Grown(np.int64)
        self.left, self.base = Grown(np.int64), Grown(np.int64)  # candidates after the last skip, and the first one's slot
        self.child = Grown(np.int32)  # by slot: -1 never asked for, -2 asked for once, else a node

    def add(self, units: list[str], skips: list[tuple[int, ...]], made: Made) -> np.ndarray:
        """New nodes."""
        first = len(self.units)
        left = made.steps - np.array([x[-1] + 1 if x else 0 for x in skips], np.int64)
        self.units += units
        self.skips += skips
        self.at.add(self.pool.n + made.at)
        self.size.add(made.size)
        self.pool.add(made.pool)
        self.base.add(self.child.n + np.cumsum(left) - left)
        self.left.add(left)
        self.child.add(np.full(int(left.sum()), -1, np.int32))
        return np.arange(first, first + len(units))


class Pieces:
    """A BPE vocabulary: the order of merges, ids and bytes of pieces."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = model.get_piece_size()
        self.ids, self.order, self.bytes, byte_ids = {}, {}, [b""] * n, {}
        for i in range(n):
            piece = model.id_to_piece(i)
            if model.is_byte(i):
                self.bytes[i] = bytes([int(piece[3:5], 16)])
                byte_ids[self.bytes[i][0]] = i
            elif not (model.is_control(i) or model.is_unknown(i) or model.is_unused(i)):
                self.ids[piece] = i
                self.order[piece] = -model.get_score(i)
                self.bytes[i] = piece.replace(MARK, " ").encode()
        self.byte_ids = byte_ids
        self.memory: dict[float, Memory] = {}
        self._tables(n)

    def _tables(self, n: int) -> None:
        """What the vectorised form reads: ids of single characters, and an open hash table from pairs of ids to merges.

        A character without a piece is -(code point + 2); -1 is padding.
        """
        ranked = sorted(self.order, key=self.order.get)
        self.rank_id = np.array([self.ids[x] for x in ranked], np.int32)
        self.char_id = -(np.arange(0x110000, dtype=np.int32) + 2)
        for piece, i in self.ids.items():
            if len(piece) == 1 and piece != MARK:
                self.char_id[ord(piece)] = i
        self.char_id[32] = self.ids.get(MARK, -34)
        self.width = n
        pairs = {self.ids[x[:k]] * n + self.ids[x[k:]]: r for r, x in enumerate(ranked) for k in range(1, len(x)) if x[:k] in self.ids and x[k:] in self.ids}
        self.slots = max(10, (8 * len(pairs)).bit_length())
        self.pair_keys = np.full(1 << self.slots, -1, np.int64)
        self.pair_rank = np.full(1 << self.slots, NONE, np.int32)
        for key, r in pairs.items():
            at = key * _SPREAD % (1 << 64) >> 64 - self.slots
            while self.pair_keys[at] >= 0:
                at = (at + 1) % (1 << self.slots)
            self.pair_keys[at], self.pair_rank[at] = key, r

    def _candidates(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair's merge; NONE without one."""
        out = np.full(len(left), NONE, np.int32)
        todo = np.flatnonzero((left >= 0) & (right >= 0))
        keys = left[todo].astype(np.int64) * self.width + right[todo]
        at = (keys.astype(np.uint64) * np.uint64(_SPREAD) >> np.uint64(64 - self.slots)).astype(np.int64)
        while len(todo):
            there = self.pair_keys[at]
            hit = there == keys
            out[todo[hit]] = self.pair_rank[at[hit]]
            on = ~hit & (there >= 0)
            todo, keys, at = todo[on], keys[on], (at[on] + 1) % len(self.pair_keys)
        return out

    def segment_many(self, units: list[str], keys: list[int], dropout: float) -> list[tuple[int, ...]]:
        """segment() for many units at once, as array steps over all of them: one candidate of each unit a round."""
        made = self._replayed(units, np.array([k & _ALL for k in keys], np.uint64), None, dropout)
        return [tuple(made.pool[a : a + n].tolist()) for a, n in zip(made.at.tolist(), made.size.tolist(), strict=True)]

    def _replayed(self, units: list[str], keys: np.ndarray | None, skips: list[tuple[int, ...]] | None, dropout: float) -> Made:
        """Segmentations of units, with skips drawn by keys or at given places."""
        at, size, steps = (np.zeros(len(units), np.int64) for _ in range(3))
        pools: list[np.ndarray] = []
        n = 0
        widths = (8, 12, 20, SHORT)
        group = np.searchsorted(widths, np.fromiter(map(len, units), np.int64, len(units)))
        for g, width in enumerate(widths):
            members = np.flatnonzero(group == g)
            for start in range(0, len(members), 20_000):
                part = members[start : start + 20_000]
                rows = part.tolist()
                fixed = None
                if keys is None:
                    fixed = np.full((len(rows), 1 + max(len(skips[k]) for k in rows)), NEVER)
                    for row, k in enumerate(rows):
                        if skips[k]:
                            fixed[row, : len(skips[k])] = skips[k]
                made = self._rounds([units[k] for k in rows], None if keys is None else keys[part], fixed, width, dropout)
                at[part], size[part], steps[part] = n + made.at, made.size, made.steps
                pools.append(made.pool)
                n += len(made.pool)
        for k in np.flatnonzero(group == len(widths)).tolist():
            ids = self.segment(units[k], int(keys[k]), dropout)
            at[k], size[k] = n, len(ids)
            pools.append(np.array(ids, np.int32))
            n += len(ids)
        return Made(np.concatenate(pools) if pools else np.empty(0, np.int32), at, size, steps)

    def _rounds(self, units: list[str], keys: np.ndarray | None, fixed: np.ndarray | None, width: int, dropout: float) -> Made:
        n = len(units)
        at, size, steps = (np.zeros(n, np.int64) for _ in range(3))
        pools: list[np.ndarray] = []
        total = 0
        points = np.array(units, f"<U{width}").view(np.uint32).reshape(n, width)
        columns = np.arange(width)
        symbols = np.where(columns < np.array([len(u) for u in units])[:, None], self.char_id[points], -1).astype(np.int32)
        agenda = self._candidates(symbols[:, :-1].ravel(), symbols[:, 1:].ravel()).reshape(n, width - 1)
        live, depth = np.arange(n), np.zeros(n, np.int64)
        skip = fixed[:, 0].copy() if keys is None else _taken(keys, 0, dropout)
        for step in itertools.count():
            if not len(live):
                break
            k = agenda.argmin(1)
            best = agenda[np.arange(len(live)), k]
            over = best == NONE
            if over.any():
                done, row = live[over], symbols[over]
                steps[done] = step
                by_bytes = (row < -1).any(1)
                for i, x in zip(done[by_bytes].tolist(), row[by_bytes].tolist(), strict=True):
                    pools.append(np.array(self._ids(x), np.int32))
                    at[i], size[i] = total, len(pools[-1])
                    total += len(pools[-1])
                done, row = done[~by_bytes], row[~by_bytes]
                there = row >= 0
                size[done] = some = there.sum(1)
                at[done] = total + np.cumsum(some) - some
                pools.append(row[there])
                total += len(pools[-1])
                on = ~over
                live, symbols, agenda, k, best = live[on], symbols[on], agenda[on], k[on], best[on]
                if not len(live):
                    break
            rows = np.arange(len(live))
            skipped = skip[live] == step
            if skipped.any():
                rows = np.flatnonzero(skipped)
                agenda[rows, k[rows]] = NONE
                i = live[rows]
                depth[i] += 1
                skip[i] = fixed[i, depth[i]] if keys is None else step + 1 + _taken(keys[i], depth[i], dropout)
                rows = np.flatnonzero(~skipped)
                k[skipped] = width  # nothing moves
            symbols[rows, k[rows]] = self.rank_id[best[rows]]
            symbols = np.take_along_axis(symbols, np.minimum(columns + (columns > k[:, None]), width - 1), 1)
            symbols[rows, -1] = -1
            agenda = np.take_along_axis(agenda, np.minimum(columns[:-1] + (columns[:-1] >= k[:, None]), width - 2), 1)
            agenda[rows, -1] = NONE
            for shift in (-1, 0):
                c = k[rows] + shift
                on = (c >= 0) & (c < width - 1)
                some, c = rows[on], c[on]
                agenda[some, c] = self._candidates(symbols[some, c], symbols[some, c + 1])
        return Made(np.concatenate(pools) if pools else np.empty(0, np.int32), at, size, steps)

    def _ids(self, row: list[int]) -> tuple[int, ...]:
        """Ids of a row of symbols up to its padding; characters without a piece become bytes."""
        ids = tuple(row[: row.index(-1)] if row[-1] == -1 else row)
        if ids and min(ids) < 0:
            return tuple(x for i in ids for x in ([i] if i >= 0 else [self.byte_ids[b] for b in chr(-i - 2).encode()]))
        return ids

    def segment(self, unit: str, key: int, dropout: float) -> tuple[int, ...]:
        """Ids of one unit."""
        symbols = [*unit.replace(MARK, "\0").replace(" ", MARK)] if MARK in unit else [*unit.replace(" ", MARK)]
        merged = self._merged(symbols, key & _ALL, dropout)
        ids = self.ids
        try:
            return tuple([ids[s] for s in merged])
        except KeyError:
            pass
        out = []
        for s in merged:
            i = ids.get(s)
            if i is None:  # bytes; a \0 stands for a space mark of the text where the text has one
                out += [self.byte_ids[x] for x in (MARK if s == "\0" and MARK in unit else s).encode()]
            else:
                out.append(i)
        return tuple(out)

    def _merged(self, symbols: list[str], key: int, dropout: float) -> list[str]:
        """Merges from the agenda, best score first and leftmost among equals.

        A skipped candidate is skipped for good.
        """
        order = self.order
        reach = _reach(dropout).tolist()
        depth = step = 0

        def taken() -> int:
            nonlocal depth
            if dropout <= 0:
                return int(NEVER)
            n = 0
            while True:
                x = (key + depth * _DEEPER) & _ALL
                x = (x ^ x >> 30) * 0xBF58476D1CE4E5B9 & _ALL
                x = (x ^ x >> 27) * 0x94D049BB133111EB & _ALL
                more = len(reach) - bisect_right(reach, (x ^ x >> 31) >> 11)
                depth += 1
                n += more
                if more < FURTHEST:
                    return n

        skip = taken()
        n = len(symbols)
        agenda = [(order[piece], k, piece) for k in range(n - 1) if (piece := symbols[k] + symbols[k + 1]) in order]
        if not agenda:
            return symbols
        after, before = [*range(1, n), -1], [*range(-1, n - 1)]
        heapify(agenda)
        while agenda:
            _, k, piece = heappop(agenda)
            j = after[k]
            left = symbols[k]
            if not left or j < 0 or left + symbols[j] != piece:
                continue  # one of its sides has merged already
            step += 1
            if step > skip:
                skip = step + taken()
                continue
            symbols[k], symbols[j] = piece, ""
            right = after[k] = after[j]
            if right >= 0:
                before[right] = k
                longer = piece + symbols[right]
                if longer in order:
                    heappush(agenda, (order[longer], k, longer))
            left = before[k]
            if left >= 0:
                longer = symbols[left] + piece
                if longer in order:
                    heappush(agenda, (order[longer], left, longer))
        return [s for s in symbols if s]

    def encode(self, text: str, key: int, seed: int = 0, dropout: float = DROPOUT) -> list[int]:
        """Ids of a text. key: of its document."""
        return self.encode_many([text], [key], seed, dropout)[0].tolist()

    def encode_many(self, texts: list[str], keys: list[int], seed: int = 0, dropout: float = DROPOUT) -> list[np.ndarray]:
        """Ids of texts; segmentations that aren't remembered are worked out together."""
        split = [_UNIT.findall(t) for t in texts]
        units = [*itertools.chain.from_iterable(split)]
        if not units:
            return [np.empty(0, np.int32) for _ in texts]
        own = np.concatenate([occurrence_keys(key, seed, len(x)) for key, x in zip(keys, split, strict=True)])
        memory = self.memory.get(dropout)
        if memory is None or len(memory.units) > REMEMBERED or len(memory.once) > REMEMBERED:
            memory = self.memory[dropout] = Memory()
        node = np.fromiter(map(memory.roots.get, units, itertools.repeat(-1)), np.int64, len(units))
        new = np.flatnonzero(node < 0)
        often = Counter(units[i] for i in new.tolist())
        roots = [u for u, n in often.items() if len(u) <= SHORT and (n > 1 or u in memory.once)]
        if roots:
            bare = [()] * len(roots)
            memory.roots |= zip(roots, memory.add(roots, bare, self._replayed(roots, None, bare, dropout)).tolist(), strict=True)
            memory.once.difference_update(roots)
            node[new] = [memory.roots.get(units[i], -1) for i in new.tolist()]
        new = new[node[new] < 0]
        memory.once.update(u for i in new.tolist() if len(u := units[i]) <= SHORT)
        single = [new]  # worked out for this occurrence alone
        walking = np.flatnonzero(node >= 0)
        for depth in itertools.count():
            taken = _taken(own[walking], depth, dropout)
            on = taken < memory.left.all[node[walking]]
            walking, taken = walking[on], taken[on]
            if not len(walking):
                break
            slot = memory.base.all[node[walking]] + taken
            rare, first, n = np.unique(slot[memory.child.all[slot] < 0], return_index=True, return_counts=True)
            if len(rare):
                missing = np.flatnonzero(memory.child.all[slot] < 0)
                again = (n > 1) | (memory.child.all[rare] == -2)
                memory.child.all[rare[~again]] = -2
                if again.any():
                    at = missing[first[again]]
                    parents = node[walking[at]].tolist()
                    names = [memory.units[x] for x in parents]
                    skips = [(*(old := memory.skips[x]), (old[-1] + 1 if old else 0) + g) for x, g in zip(parents, taken[at].tolist(), strict=True)]
                    ids = memory.add(names, skips, self._replayed(names, None, skips, dropout))
                    memory.child.all[rare[again]] = ids
            node[walking] = memory.child.all[slot]
            single.append(walking[node[walking] < 0])
            walking = walking[node[walking] >= 0]
        alone = np.concatenate(single)
        made = self._replayed([units[i] for i in alone.tolist()], own[alone], None, dropout)
        known = node >= 0
        at, size = np.empty(len(units), np.int64), np.empty(len(units), np.int64)
        at[known], size[known] = memory.at.all[node[known]], memory.size.all[node[known]]
        at[alone], size[alone] = memory.pool.n + made.at, made.size
        pool = np.concatenate([memory.pool.all[: memory.pool.n], made.pool])
        ends = np.cumsum(size)
        ids = pool[np.repeat(at - (ends - size), size) + np.arange(ends[-1])]
        borders = np.concatenate([[0], ends])[np.cumsum([0, *map(len, split)])]
        return [ids[a:b] for a, b in itertools.pairwise(borders.tolist())]

    def decode(self, ids: list[int]) -> str:
        return b"".join(map(self.bytes.__getitem__, ids)).decode("utf-8", "replace")


@functools.lru_cache(4)
def pieces(path: str, seed: int, dropout: float) -> Pieces:
    """One vocabulary with its memory for each setting, kept by the worker."""
    return Pieces(path)


def _encoded(p: Pieces, batch: pa.RecordBatch, seed: int, dropout: float) -> Iterator[tuple[str, np.ndarray]]:
    """(text, ids) of each row of (doc_id, text), in groups of about TOGETHER characters."""
    texts: list[str] = []
    keys: list[int] = []
    size = 0
    for d, t in zip(batch.column(0), batch.column(1), strict=True):
        texts.append(t.as_py() or "")
        keys.append(xxhash.xxh64_intdigest(str(d.as_py()), seed & _ALL))
        size += len(texts[-1])
        if size > TOGETHER:
            yield from zip(texts, p.encode_many(texts, keys, seed, dropout), strict=True)
            texts, keys, size = [], [], 0
    yield from zip(texts, p.encode_many(texts, keys, seed, dropout), strict=True)


def encode_documents(docs: DataFrame, doc_id: Column, text: Column, path: str, seed: int = 0, dropout: float = DROPOUT) -> DataFrame:
    """doc_id and ids (array<int>)."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = pieces(path, seed, dropout)
        for batch in batches:
            ids = [x for _, x in _encoded(p, batch, seed, dropout)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return docs.select(doc_id.cast("long").alias("doc_id"), text.alias("text")).mapInArrow(encode, "doc_id long, ids array<int>")


def decode_documents(encoded: DataFrame, path: str) -> DataFrame:
    """doc_id and text, from doc_id and ids."""

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = pieces(path, 0, 0.0)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([p.decode(x or []) for x in batch.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(decode, "doc_id long, text string")


def round_trip(docs: DataFrame, doc_id: Column, text: Column, path: str, seed: int = 0, dropout: float = DROPOUT) -> DataFrame:
    """doc_id, n_chars, n_pieces, ids_crc32, decoded_sha256 and lossless, without sending the ids anywhere."""

    def trip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = pieces(path, seed, dropout)
        for batch in batches:
            made = []
            for t, ids in _encoded(p, batch, seed, dropout):
                back = p.decode(ids.tolist())
                made.append((len(t), len(ids), zlib.crc32(ids.astype("<u4")), hashlib.sha256(back.encode()).hexdigest(), back == t))
            cols = list(zip(*made, strict=True)) or [[]] * 5
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))], names=["doc_id", "n_chars", "n_pieces", "ids_crc32", "decoded_sha256", "lossless"])

    return docs.select(doc_id.cast("long").alias("doc_id"), text.alias("text")).mapInArrow(trip, "doc_id long, n_chars long, n_pieces long, ids_crc32 long, decoded_sha256 string, lossless boolean")
