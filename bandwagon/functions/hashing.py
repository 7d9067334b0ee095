"""Min-wise hashing of token sets: hash families, signatures, bands, similarity.

Tokens are strings (``attribute=value``) or longs (dictionary codes).  NULL elements stand for attributes
that an item doesn't have; they are never hashed.  Two families:

* ``AffineFamily``: (a * x + b) mod p on a portable base (MD5 prefix of a string, the long itself), the same
  number in every SQL engine; products stay under 2^62.
* ``Xx64Family``: the built-in 64-bit hash with the function's number as a second argument, for very large
  vocabularies, where 31 bits would collide.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

PRIME = 2_147_483_647
#: Constants of the 64-bit hash that Spark's xxhash64 is made of.
XX1, XX2, XX3, XX4, XX5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def md5_int(text: str, digits: int = 8) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[:digits], 16)


def md5_long(text: Column, digits: int = 8) -> Column:
    """The first hex digits of MD5 as a number; 15 digits fit a BIGINT."""
    return F.conv(F.substring(F.md5(text), 1, digits), 16, 10).cast("long")


def base(token: Column, kind: T.DataType, prime: int = PRIME) -> Column:
    return (F.pmod(token, F.lit(prime)) if isinstance(kind, T.LongType | T.IntegerType) else md5_long(token) % prime).cast("long")


def affine(x: Column | np.ndarray, a: Column | int, b: Column | int, prime: int = PRIME) -> Column | np.ndarray:
    """One function of the family, on columns and on arrays."""
    return (a * x + b) % prime


def _turned(x: np.ndarray, bits: int) -> np.ndarray:
    return x << np.uint64(bits) | x >> np.uint64(64 - bits)


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ h >> np.uint64(33)) * XX2
    h = (h ^ h >> np.uint64(29)) * XX3
    return h ^ h >> np.uint64(32)


def xx64_int(x: np.ndarray, seed: np.ndarray) -> np.ndarray:
    """Spark's xxhash64 of an int after what ``seed`` (42 at first) has hashed; arrays of uint64."""
    h = seed + (XX5 + np.uint64(4)) ^ (x.astype(np.int64).view(np.uint64) & np.uint64(0xFFFFFFFF)) * XX1
    return _mixed(_turned(h, 23) * XX2 + XX3)


def xx64_long(x: np.ndarray, seed: np.ndarray) -> np.ndarray:
    h = seed + (XX5 + np.uint64(8)) ^ _turned(x.astype(np.int64).view(np.uint64) * XX2, 31) * XX1
    return _mixed(_turned(h, 27) * XX1 + XX4)


def xx64_text(x: bytes, seed: np.ndarray) -> np.ndarray:
    """Of a text of 4 to 7 bytes."""
    if not 4 <= len(x) < 8:
        raise ValueError("4 to 7 bytes")
    h = seed + (XX5 + np.uint64(len(x))) ^ np.array([int.from_bytes(x[:4], "little")], np.uint64) * XX1
    h = _turned(h, 23) * XX2 + XX3
    for c in x[4:]:
        h = _turned(h ^ np.array([c], np.uint64) * XX5, 11) * XX1
    return _mixed(h)


@dataclass(frozen=True)
class AffineFamily:
    n: int
    seed: int = 1
    prime: int = PRIME

    def parameters(self) -> list[tuple[int, int]]:
        """(a, b) of each function, drawn from the seed alone; a prefix of a longer family is the shorter one."""
        return [(1 + md5_int(f"{self.seed}/a/{i}") % (self.prime - 1), md5_int(f"{self.seed}/b/{i}") % self.prime) for i in range(self.n)]

    def signature(self, tokens: Column, kind: T.DataType) -> Column:
        """Expression form, in the JVM."""
        a = F.array(*(F.lit(x).cast("long") for x, _ in self.parameters()))
        b = F.array(*(F.lit(y).cast("long") for _, y in self.parameters()))
        bases = F.transform(F.filter(tokens, lambda t: t.isNotNull()), lambda t: base(t, kind, self.prime))
        return F.zip_with(a, b, lambda x, y: F.array_min(F.transform(bases, lambda t: affine(t, x, y, self.prime))))


@dataclass(frozen=True)
class Xx64Family:
    n: int
    seed: int = 1

    def signature(self, tokens: Column, kind: T.DataType) -> Column:
        present = F.filter(tokens, lambda t: t.isNotNull())
        one = lambda i: lambda t: F.xxhash64(t, F.lit(self.seed), F.lit(i))  # noqa: E731  a second parameter would be the element's place
        return F.array(*(F.array_min(F.transform(present, one(i))) for i in range(self.n)))


Family = AffineFamily | Xx64Family


def element_type(df: DataFrame, column: str) -> T.DataType:
    return df.schema[column].dataType.elementType


def affine_minima(bases: np.ndarray, starts: np.ndarray, family: AffineFamily) -> np.ndarray:
    """items x n minima; bases of all items in a row, starts: where each (non-empty) item begins."""
    out = np.empty((len(starts), family.n), np.int64)
    width = len(bases) // max(1, len(starts))
    if family.prime == PRIME and width and len(bases) == width * len(starts) and np.array_equal(starts, np.arange(len(starts)) * width):
        step = max(1, (1 << 16) // width)  # what stays near the processor
        known = family.parameters()
        for x in range(0, len(starts), step):
            part = np.ascontiguousarray(bases[x * width : (x + step) * width].reshape(-1, width).T)
            y, z = np.empty((2, *part.shape), np.int64), np.empty((2, *part.shape), np.uint32)
            for i, (a, b) in enumerate(known):
                np.multiply(part, a, out=y[0])
                y[0] += b
                np.right_shift(y[0], 31, out=y[1])  # 2^31 is 1 modulo the prime
                y[0] &= PRIME
                y[0] += y[1]
                z[0] = y[0]
                np.right_shift(z[0], np.uint32(31), out=z[1])
                z[0] &= np.uint32(PRIME)
                z[0] += z[1]
                np.subtract(z[0], np.uint32(PRIME), out=z[1])  # below the prime this wraps to a large number
                out[x : x + step, i] = np.minimum(z[0], z[1], out=z[0]).min(0)
        return out
    for i, (a, b) in enumerate(family.parameters()):
        out[:, i] = np.minimum.reduceat(affine(bases, a, b, family.prime), starts)
    return out


def signatures(items: DataFrame, family: Family, tokens: str = "tokens") -> DataFrame:
    """items with ``signature`` (null for an item without a present token).

    The affine family runs as a vectorised Arrow kernel over whole batches, which does the same arithmetic as
    the expression; the 64-bit family stays an expression.
    """
    kind = element_type(items, tokens)
    if isinstance(family, Xx64Family):
        some = F.exists(tokens, lambda t: t.isNotNull())
        return items.withColumn("signature", F.when(some, family.signature(F.col(tokens), kind)))
    where = items.columns.index(tokens)
    is_long = isinstance(kind, T.LongType | T.IntegerType)

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[str, int] = {}
        for batch in batches:
            lists = batch.column(where)
            offsets = lists.offsets.to_numpy().astype(np.int64)
            values = lists.flatten()
            offsets = offsets - offsets[0]
            if lists.null_count:  # a null list has no values
                sizes = np.where(lists.is_null().to_numpy(zero_copy_only=False), 0, np.diff(offsets))
                offsets = np.concatenate([[0], np.cumsum(sizes)])
            there = values.is_valid().to_numpy(zero_copy_only=False)
            if is_long:
                bases = values.fill_null(0).to_numpy().astype(np.int64) % family.prime
            else:
                encoded = values.dictionary_encode()
                words = encoded.dictionary.to_pylist()
                for w in words:
                    if w not in known:
                        known[w] = md5_int(w) % family.prime
                table = np.array([known[w] for w in words] or [0], np.int64)
                bases = table[encoded.indices.fill_null(0).to_numpy()]
            counts = np.concatenate([[0], np.cumsum(there)])[offsets]
            bases = bases[there]
            some = np.flatnonzero(np.diff(counts))
            minima = affine_minima(bases, counts[some], family) if len(some) else np.zeros((0, family.n), np.int64)
            ends = np.zeros(batch.num_rows + 1, np.int64)
            ends[some + 1] = family.n
            made = pa.ListArray.from_arrays(pa.array(np.cumsum(ends), pa.int32()), pa.array(minima.ravel()), mask=pa.array(np.diff(counts) == 0))
            yield pa.RecordBatch.from_arrays([*batch.columns, made], names=[*batch.schema.names, "signature"])

    schema = T.StructType([*items.schema.fields, T.StructField("signature", T.ArrayType(T.LongType()))])
    return items.mapInArrow(sign, schema)


def bands(signature: Column, b: int, r: int) -> Column:
    """array<struct<band, bucket>>: the bucket is a 60-bit digest of the band's r minima; the band is part of the key."""
    return F.transform(F.sequence(F.lit(0), F.lit(b - 1)), lambda i: F.struct(i.alias("band"), md5_long(F.concat_ws(",", F.transform(F.slice(signature, i * r + 1, r), lambda x: x.cast("string"))), 15).alias("bucket")))


def present_only(tokens: Column, absent_suffix: str | None = "-0") -> Column:
    """Tokens that say that a feature is there; None keeps the absent ones as well (an ablation)."""
    some = F.filter(tokens, lambda t: t.isNotNull())
    return some if absent_suffix is None else F.filter(some, lambda t: ~t.endswith(absent_suffix))


def estimate_jaccard(a: Column, b: Column) -> Column:
    """Share of equal minima."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x == y).cast("int")), F.lit(0), lambda s, x: s + x) / F.size(a)


def jaccard(a: Column, b: Column) -> Column:
    union = F.size(F.array_union(a, b))
    return F.when(union > 0, F.size(F.array_intersect(a, b)) / union).otherwise(F.lit(0.0))


def permutation_minhash(items: DataFrame, seed: int, tokens: str = "tokens") -> DataFrame:
    """item_id, first_row: the definition that hashing simulates, on an explicit permutation of the vocabulary.

    The permutation is one global order of distinct tokens, so it is for checks on small vocabularies.
    """
    from pyspark.sql import Window

    flat = items.select("item_id", F.explode(tokens).alias("token")).where("token is not null")
    order = flat.select("token").distinct().withColumn("row", F.row_number().over(Window.orderBy(F.md5(F.concat(F.lit(f"{seed}/"), F.col("token").cast("string"))), "token")))
    return flat.join(order, "token").groupBy("item_id").agg(F.min("row").cast("long").alias("first_row"))


def plane(seed: int, i: int, dim: int) -> np.ndarray:
    """A random direction, the same on every machine."""
    return np.random.Generator(np.random.PCG64(md5_int(f"{seed}/plane/{i}"))).standard_normal(dim)


def sign_signatures(items: DataFrame, n: int, seed: int, vector: str = "vector") -> DataFrame:
    """items with ``signature``: n bits, the signs of random projections (for numeric items)."""
    where = items.columns.index(vector)

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        planes = None
        for batch in batches:
            lists = batch.column(where)
            flat = lists.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
            if not batch.num_rows:
                continue
            rows = flat.reshape(batch.num_rows, -1)
            if planes is None:
                planes = np.stack([plane(seed, i, rows.shape[1]) for i in range(n)], 1)
            bits = (rows @ planes > 0).astype(np.int64)
            made = pa.ListArray.from_arrays(pa.array(np.arange(batch.num_rows + 1) * n, pa.int32()), pa.array(bits.ravel()))
            yield pa.RecordBatch.from_arrays([*batch.columns, made], names=[*batch.schema.names, "signature"])

    return items.mapInArrow(sign, T.StructType([*items.schema.fields, T.StructField("signature", T.ArrayType(T.LongType()))]))
