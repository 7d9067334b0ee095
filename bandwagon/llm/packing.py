"""Best-fit packing of token sequences by bin completion.

Lengths are at most the sequence size, so a histogram of lengths has a bounded number of rows
whatever the corpus; the search runs on that histogram and finds fillings with multiplicities
("these lengths together, so many times").  Pieces then find their places by their rank within
their length, in a broadcast join with the fillings.

The search takes the largest length left, enumerates undominated fillings of the rest of its
sequence, and goes on with the one of least waste; a branch dies when its waste exceeds what a
better solution than the incumbent may waste.  The first incumbent is best-fit decreasing.  A first
round looks at a few fillings of each sequence only, the second at all of them in all multiplicities: if it
ends, its result is proven.  Both share a budget of steps; the lower bound is reported beside the result, so
that a gap shows.

Defined results: null and empty texts have only the end token; repeated rows are packed one by
one; a null doc_id is packed like any other; an empty table gives an empty table.
"""

from __future__ import annotations

import functools
import json
import zlib
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bandwagon.llm._tables import written

SEQUENCE = 2048
#: Ranks within a length are counted in so many buckets, so that a frequent length is no single task.
RANK_BUCKETS = 64

Filling = tuple[tuple[int, int], ...]  # (length, how often), largest first


def pattern_of_bytes() -> dict[str, int]:
    """The printable stand-ins that byte-level vocabularies use for bytes."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


#: Fixed value: the splitting pattern of the byte-level vocabulary.
SPLIT = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


@functools.lru_cache(2)
def encoder(path: str):
    """text -> uint32 ids, as the tokenizers library gives them without added special tokens: a special string in the text is its own id.

    The ranks come from the tokenizers file; a text that the fast library refuses goes to tokenizers.
    """
    import tiktoken

    with open(path, encoding="utf-8") as f:
        whole = json.load(f)
    special = {x["content"]: x["id"] for x in whole["added_tokens"]}
    back = pattern_of_bytes()
    ranks = {bytes(back[c] for c in piece): i for piece, i in whole["model"]["vocab"].items() if all(c in back for c in piece) and piece not in special}
    fast = tiktoken.Encoding("corpus", pat_str=SPLIT, mergeable_ranks=ranks, special_tokens=special)

    def encode(text: str) -> np.ndarray:
        try:
            return np.array(fast.encode(text, allowed_special="all"), np.uint32)
        except BaseException as e:
            if type(e).__name__ != "PanicException":  # of the fast library, on extreme runs; it can't be imported
                raise
            from tokenizers import Tokenizer

            return np.array(Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids, np.uint32)

    return encode


def token_pieces(docs: DataFrame, doc_id: Column, text: Column, path: str, size: int = SEQUENCE) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32: each text's ids and the end id 0, cut into pieces of at most ``size``."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(path)
        for batch in batches:
            out: list[tuple] = []
            for i, t in enumerate(batch.column(1)):
                ids = np.append(encode(t.as_py() or ""), np.uint32(0)).astype("<u4")
                head = len(ids) % size or min(size, len(ids))
                edges = [0, *range(head, len(ids) + 1, size)]
                out += [(i, p, a, b - a, zlib.crc32(ids[a:b])) for p, (a, b) in enumerate(zip(edges, edges[1:], strict=False))]
            rows, *cols = zip(*out, strict=True) if out else [[]] * 5
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(rows, pa.int64())), *(pa.array(c, k) for c, k in zip(cols, (pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True))], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(doc_id.alias("doc_id"), text.alias("text")).mapInArrow(cut, "doc_id long, piece int, start long, length long, ids_crc32 long")


class Stock:
    """How many pieces of each length are left."""

    def __init__(self, counts: dict[int, int]):
        self.count = {x: c for x, c in counts.items() if c > 0}
        self.lengths = sorted(self.count)

    def take(self, filling: Filling, times: int) -> None:
        for x, k in filling:
            self.count[x] -= k * times
            if not self.count[x]:
                del self.count[x]
                self.lengths.remove(x)

    def give(self, filling: Filling, times: int) -> None:
        for x, k in filling:
            if x not in self.count:
                self.lengths.insert(bisect_right(self.lengths, x), x)
            self.count[x] = self.count.get(x, 0) + k * times


def best_fit(stock: dict[int, int], size: int) -> list[tuple[int, Filling]]:
    """Largest first, each into the fullest sequence that has room; equal sequences are handled together."""
    open_: dict[int, list[list]] = {}
    gaps: list[int] = []

    def put(gap: int, n: int, items: tuple[int, ...]) -> None:
        if gap not in open_:
            gaps.insert(bisect_right(gaps, gap), gap)
            open_[gap] = []
        open_[gap].append([n, items])

    for x in sorted(stock, reverse=True):
        left = stock[x]
        while left:
            k = bisect_right(gaps, x - 1)
            if k == len(gaps):
                fit = size // x
                whole, rest = divmod(left, fit)
                if whole:
                    put(size - fit * x, whole, (x,) * fit)
                if rest:
                    put(size - rest * x, 1, (x,) * rest)
                break
            gap = gaps[k]
            n, items = open_[gap].pop()
            if not open_[gap]:
                del open_[gap]
                gaps.pop(k)
            used = min(n, left)
            if n > used:
                put(gap, n - used, items)
            put(gap - x, used, (*items, x))
            left -= used
    return [(n, tuple(sorted(Counter(items).items(), reverse=True))) for group in open_.values() for n, items in group]


#: Steps of the search in all, and in its first round for the fillings of one sequence and the fillings that are tried.
#: They bound its time, not what it packs.
SEARCH_STEPS = 1_500_000
FILLING_STEPS = 400
FILLINGS = 4


def lower_bound(counts: dict[int, int], size: int) -> int:
    """Sequences that any packing needs: pieces over size - k can't share one with pieces of k or more, for the best k."""
    n = np.zeros(size + 1, np.int64)
    for x, c in counts.items():
        n[x] = c
    many, volume = (np.concatenate([[0], np.cumsum(v)]) for v in (n, n * np.arange(size + 1)))  # below each length
    half = size // 2
    best = 0
    for k in range(half + 1):
        alone, large = many[-1] - many[size - k + 1], many[size - k + 1] - many[half + 1]
        room = large * size - (volume[size - k + 1] - volume[half + 1])
        rest = volume[half + 1] - volume[k]
        best = max(best, int(alone + large + max(0, -(-(rest - room) // size))))
    return best


def fillings(stock: Stock, gap: int, most: int | None = FILLINGS, steps: int = FILLING_STEPS) -> tuple[list[tuple[int, tuple[int, ...]]], int, bool]:
    """Undominated ways to fill ``gap`` from the stock, least waste first: (waste, lengths); the steps taken; whether these are all.

    most: stop at so many exact fillings, and give no more than so many; None: all.
    """
    found: dict[tuple[int, ...], int] = {}
    left = [steps]
    whole = [True]
    lengths, count = stock.lengths, stock.count

    def dominated(items: tuple[int, ...], waste: int) -> bool:
        """One piece, or two together, could give way to one larger piece of the stock that fits as well."""
        for x in set(items):
            k = bisect_right(lengths, x + waste)
            if k and (y := lengths[k - 1]) > x and count[y] > items.count(y):
                return True
        if len(items) < 2:
            return False
        pair = items[-1] + items[-2]
        k = bisect_right(lengths, pair + waste)
        return k > 0 and lengths[k - 1] >= pair and count[lengths[k - 1]] > items.count(lengths[k - 1])

    def go(gap: int, top: int, items: tuple[int, ...]) -> bool:
        """True: enough exact fillings are known, or the steps are used up."""
        left[0] -= 1
        k = bisect_right(lengths, min(gap, top))
        if left[0] < 0:
            whole[0] = False
            while gap and k:  # the greedy end of this branch
                x = lengths[k - 1]
                if count[x] > items.count(x):
                    items, gap = (*items, x), gap - x
                    k = bisect_right(lengths, min(gap, x))
                else:
                    k -= 1
            found.setdefault(items, gap)
            return True
        if gap <= top and gap in count and count[gap] > items.count(gap):  # one piece closes the gap: it dominates all else
            found.setdefault((*items, gap), 0)
            if most is not None and sum(not w for w in found.values()) >= most:
                whole[0] = False
                return True
            return False
        tried = False
        for i in range(k - 1, -1, -1):
            x = lengths[i]
            if count[x] <= items.count(x):
                continue
            tried = True
            if go(gap - x, x, (*items, x)):
                return True
        if not tried and not any(count[x] > items.count(x) for x in lengths[: bisect_right(lengths, gap)]) and not dominated(items, gap):
            found.setdefault(items, gap)
        return False

    go(gap, gap, ())
    best = sorted(((w, items) for items, w in found.items()), key=lambda f: (f[0], len(f[1])))
    return best[:most], steps - left[0], whole[0] and (most is None or len(best) <= most)


class Packed(NamedTuple):
    """A solution as (times, filling), its number of sequences, the lower bound, and whether no packing has fewer sequences."""

    solution: list[tuple[int, Filling]]
    bins: int
    least: int
    proven: bool


def complete_bins(counts: dict[int, int], size: int = SEQUENCE, steps: int = SEARCH_STEPS) -> Packed:
    """As few sequences as the search finds, and never more than best fit needs.

    A filling is first used as often as the stock allows while the waste stays within what a better solution may waste;
    the second round also tries it fewer times.  When the steps run out, best fit packs what is left of the branch at hand.
    """
    total = sum(x * c for x, c in counts.items())
    least = lower_bound(counts, size)
    best = best_fit(counts, size)
    bins = sum(n for n, _ in best)
    proven = bins == least
    spent = 0
    for most, at_once in ((FILLINGS, FILLING_STEPS), (None, steps)):
        if proven or spent >= steps:
            break
        stock, path = Stock(counts), []
        wasted = used = deepest = 0
        whole = True

        def choices() -> Iterator[tuple[int, Filling, int]]:
            """(times, filling, waste) for the sequence around the largest piece left."""
            nonlocal spent, whole
            x = stock.lengths[-1]
            stock.take(((x, 1),), 1)
            found, n, all_ = fillings(stock, size - x, most, min(at_once, max(steps - spent, 1)))
            stock.give(((x, 1),), 1)
            spent += n
            whole = whole and all_
            top = [(w, tuple(sorted(Counter((x, *rest)).items(), reverse=True))) for w, rest in found]
            fewer = []
            for w, f in top:
                times = min(stock.count[y] // k for y, k in f)
                if w:
                    times = min(times, ((bins - 1) * size - total - wasted) // w)
                if times > 0:
                    yield times, f, w
                    fewer.append((times, f, w))
            if most is not None:
                whole = whole and all(t < 2 for t, _, _ in fewer)
                return
            for times, f, w in fewer:
                for t in range(times - 1, 0, -1):
                    if w * t <= (bins - 1) * size - total - wasted:
                        yield t, f, w

        def finish() -> None:
            """The path, and best fit for the rest."""
            nonlocal best, bins
            rest = best_fit(stock.count, size)
            n = used + sum(t for t, _ in rest)
            if n < bins:
                best, bins = [(t, f) for t, f, _ in path] + rest, n

        branches = [choices()]
        while branches and bins > least:
            if spent >= steps:
                whole = False
                finish()
                break
            spent += 1
            choice = next(branches[-1], None)
            if choice is None or choice[2] * choice[0] > (bins - 1) * size - total - wasted:
                if choice is None:
                    if len(path) > deepest:  # the waste is used up here: a solution may still be close
                        deepest = len(path)
                        finish()
                    branches.pop()
                    if path:
                        times, filling, waste = path.pop()
                        stock.give(filling, times)
                        wasted, used = wasted - waste * times, used - times
                continue
            times, filling, waste = choice
            stock.take(filling, times)
            path.append(choice)
            wasted, used = wasted + waste * times, used + times
            if stock.lengths:
                branches.append(choices())
            else:
                if used < bins:
                    best, bins = [(t, f) for t, f, _ in path], used
                branches.append(iter(()))
        proven = bins == least or whole
    return Packed(best, bins, least, proven)


def places(solution: list[tuple[int, Filling]]) -> list[tuple[int, int, int, int, int, int]]:
    """(length, first rank, end rank, first sequence, offset in it, pieces of this length in each)."""
    rank: Counter[int] = Counter()
    out, sequence = [], 0
    for times, filling in solution:
        offset = 0
        for x, k in filling:
            out.append((x, rank[x], rank[x] + times * k, sequence, offset, k))
            rank[x] += times * k
            offset += x * k
        sequence += times
    return out


def pack(docs: DataFrame, doc_id: Column, text: Column, path: str, size: int = SEQUENCE) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset; one row per piece.

    Beside them, equal in all rows: sequences (their number), least_sequences (no packing has fewer).
    """
    spark = docs.sparkSession
    pieces = written(token_pieces(docs, doc_id, text, path, size), "pieces")
    pieces = pieces.withColumn("__bucket", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(RANK_BUCKETS)).cast("int"))
    counts = written(pieces.groupBy("length", "__bucket").agg(F.count(F.lit(1)).alias("n")), "lengths")  # at most size * RANK_BUCKETS rows
    histogram = {r.length: r.n for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most size rows
    # one row a length, with the pieces in earlier buckets: at most size rows of RANK_BUCKETS numbers are broadcast
    earlier = lambda b: F.aggregate(F.filter("found", lambda f: f["__bucket"] < b), F.lit(0).cast("long"), lambda n, f: n + f.n)
    found = counts.groupBy("length").agg(F.collect_list(F.struct("__bucket", "n")).alias("found"))
    before = written(found.select("length", F.transform(F.sequence(F.lit(0), F.lit(RANK_BUCKETS - 1)), earlier).alias("__before")), "ranks")
    packed = complete_bins(histogram, size)
    slots = spark.createDataFrame(places(packed.solution), "length long, __from long, __to long, __sequence long, __offset long, __each long")
    ranked = pieces.withColumn("__row", F.row_number().over(Window.partitionBy("length", "__bucket").orderBy("doc_id", "piece", "ids_crc32")))
    ranked = ranked.join(F.broadcast(before), "length").withColumn("__rank", F.element_at("__before", F.col("__bucket") + 1) + F.col("__row") - 1)
    at = F.col("__rank") - F.col("__from")
    return (
        ranked.join(F.broadcast(slots.withColumnRenamed("length", "__length")), (F.col("length") == F.col("__length")) & (F.col("__rank") >= F.col("__from")) & (F.col("__rank") < F.col("__to")))
        .select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("__sequence") + F.floor(at / F.col("__each"))).cast("long").alias("sequence_id"), (F.col("__offset") + at % F.col("__each") * F.col("length")).cast("long").alias("offset"), F.lit(packed.bins).cast("long").alias("sequences"), F.lit(packed.least).cast("long").alias("least_sequences"))
    )
