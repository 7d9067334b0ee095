"""Language of documents as a mixture, fitted by expectation-maximisation.

Training counts letter n-grams (hashed) by language.  A document's items are its words; each word
has a likelihood under each language from its n-grams.  EM estimates the document's language
proportions; languages are then dropped one by one as long as the penalised likelihood (half the
log of the number of words for each language in use) does not fall.  The prediction is the language
with the largest share, and its share is the score.

Defined results: null text or text without a letter is ``und`` with score 0; rows with a null
language never train; with nothing to train on, all documents are ``und``; repeated rows get equal
results; an empty table gives an empty table.  Kept columns may not be called like the two that are added, in
whatever case, and more than MOST_LANGUAGES languages are refused: both raise ValueError.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bandwagon.llm._words import mix, text_chunks

UNDETERMINED = "und"
#: n-gram lengths in bytes and the number of hashed n-grams.
ORDERS = (2, 3, 4)
BUCKETS = 1 << 15
ROUNDS = 8
#: A model has a column for each; more values than this are no languages, and training refuses them.
MOST_LANGUAGES = 1000

_LETTER = np.zeros(256, bool)
_LETTER[[*range(65, 91), *range(97, 123), *range(128, 256)]] = True


@dataclass(frozen=True)
class Model:
    """Log-probabilities of hashed n-grams, one column a language; small: BUCKETS x languages."""

    languages: tuple[str, ...]
    table: np.ndarray


def _grams(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashed n-grams of the letter words of all rows: buckets, the word of each, the first word of each row.

    Every word is taken with one separator on each side, so word starts and ends are features.
    """
    letters = _LETTER[data]
    n = len(data)
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    before = np.concatenate([[False], letters])
    after = np.concatenate([letters, [False]])
    starts = np.flatnonzero(after & (~before | edge))
    ends = np.flatnonzero(before & (~after | edge))
    first = np.searchsorted(starts, offsets)
    size = ends - starts + 2
    at = np.concatenate([[0], np.cumsum(size)])
    padded = np.full(at[-1] + 4, 32, np.uint8)
    index = np.arange(at[-1]) - np.repeat(at[:-1], size) - 1
    inner = (index >= 0) & (index < np.repeat(ends - starts, size))
    padded[: at[-1]][inner] = data[(index + np.repeat(starts, size))[inner]]
    word = np.repeat(np.arange(len(starts)), size)
    code = padded.astype(np.uint32)
    buckets, words = [], []
    wide = code[: at[-1]].copy()
    for order in range(1, max(ORDERS) + 1):
        if order > 1:
            wide = wide | (code[order - 1 : order - 1 + at[-1]] << np.uint32(8 * (order - 1)))
        if order in ORDERS:
            fits = np.arange(at[-1]) + order <= np.repeat(at[1:], size)
            hashed = (wide[fits] + np.uint32(order)) * np.uint32(0x9E3779B1)
            buckets.append((hashed ^ (hashed >> np.uint32(15))) & np.uint32(BUCKETS - 1))
            words.append(word[fits])
    return np.concatenate(buckets), np.concatenate(words), first


def _prepared(column: pa.Array) -> pa.Array:
    return pc.utf8_lower(column)


def train(docs: DataFrame, text: str, lang: str, most_per_language: int | None = None, key: Column | None = None) -> Model:
    """Counts of n-grams by language over the rows given (with ``most_per_language``: a hash sample of about that size).

    Each task adds up its rows; what is shuffled and collected is one vector of BUCKETS counts a language and task.
    """
    rows = docs.where(F.col(lang).isNotNull() & F.col(text).isNotNull())
    found = rows.groupBy(F.col(lang).alias("l")).agg(F.count(F.lit(1)).alias("n")).limit(MOST_LANGUAGES + 1).collect()
    if len(found) > MOST_LANGUAGES:
        raise ValueError(f"the language column has over {MOST_LANGUAGES} values")
    counts = {r.l: r.n for r in found}
    languages = tuple(sorted(x for x in counts if x != UNDETERMINED))
    if not languages:
        return Model((), np.zeros((BUCKETS, 0), np.float32))
    if most_per_language:
        share = F.lit(0.0)
        for x in languages:
            share = F.when(F.col(lang) == x, F.lit(min(1.0, most_per_language / counts[x]))).otherwise(share)
        rows = rows.where(F.pmod(F.xxhash64(key), F.lit(1 << 20)) < share * (1 << 20))
    number = {x: i for i, x in enumerate(languages)}

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros((len(languages), BUCKETS), np.int64)
        for batch in batches:
            labels = np.array([number.get(x, -1) for x in batch.column(1).to_pylist()])
            for i, j, data, off in text_chunks(_prepared(batch.column(0))):
                buckets, words, first = _grams(data, off)
                of = np.repeat(labels[i:j], np.diff(first))[words]
                for k in np.unique(of[of >= 0]):
                    table[k] += np.bincount(buckets[of == k], minlength=BUCKETS)
        k, b = np.nonzero(table)
        yield pa.RecordBatch.from_arrays([pa.array(k, pa.int32()), pa.array(b, pa.int32()), pa.array(table[k, b], pa.int64())], names=["k", "b", "n"])

    found = rows.select(text, lang).mapInArrow(count, "k int, b int, n long").groupBy("k", "b").agg(F.sum("n").alias("n"))
    blobs = found.groupBy("k").agg(F.sort_array(F.collect_list(F.struct("b", "n"))).alias("v"))  # at most BUCKETS entries each
    table = np.full((BUCKETS, len(languages)), 0.5)
    for r in blobs.toLocalIterator():
        pairs = np.array([(x.b, x.n) for x in r.v])
        table[pairs[:, 0], r.k] += pairs[:, 1]
    return Model(languages, np.log(table / table.sum(0)).astype(np.float32))


def _mixture(like: np.ndarray, first: np.ndarray, weight: np.ndarray, theta: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """EM for all rows at once: proportions and log-likelihood. like: words x languages; weight: of each word."""
    sizes = np.diff(first)
    row = np.repeat(np.arange(len(sizes)), sizes)
    some = sizes > 0
    at = first[:-1][some]
    total = np.add.reduceat(weight, at) if len(at) else np.zeros(0)
    for _ in range(ROUNDS):
        joint = like * theta[row]
        joint *= (weight / np.maximum(joint.sum(1), 1e-30))[:, None]
        if len(at):
            theta = theta.copy()
            theta[some] = np.add.reduceat(joint, at, 0) / total[:, None]
    seen = np.log(np.maximum((like * theta[row]).sum(1), 1e-30)) * weight
    score = np.zeros(len(sizes))
    if len(at):
        score[some] = np.add.reduceat(seen, at)
    return theta, score


def infer(model: Model, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Rows x languages: proportions of the selected language set."""
    n, k = len(offsets) - 1, len(model.languages)
    buckets, words, first = _grams(data, offsets)
    m = int(first[-1])
    logs = np.stack([np.bincount(words, model.table[buckets, x], m) for x in range(k)], 1) if m else np.zeros((0, k))
    logs -= logs.max(1, keepdims=True) if m else 0
    like = np.exp(np.maximum(logs, -30.0)).astype(np.float64)
    ones = np.ones(m)
    active = np.ones((n, k), bool)
    theta, score = _mixture(like, first, ones, np.full((n, k), 1.0 / max(k, 1)))
    cost = 0.5 * np.log(np.maximum(np.diff(first), 2))
    live = np.arange(n)
    while len(live) and k > 1:  # drop the smallest share where that does not lower the penalised likelihood
        trial = active[live].copy()
        trial[np.arange(len(live)), np.where(trial, theta[live], np.inf).argmin(1)] = False
        sizes = np.diff(first)[live]
        of = np.concatenate([[0], np.cumsum(sizes)])
        take = np.arange(of[-1]) + np.repeat(first[:-1][live] - of[:-1], sizes)
        start = np.where(trial, np.maximum(theta[live], 1e-6), 0)
        got, new = _mixture(like[take], of, ones[take], start / start.sum(1, keepdims=True))
        better = new + cost[live] >= score[live]
        rows = live[better]
        active[rows], theta[rows], score[rows] = trial[better], got[better], new[better]
        live = rows[active[rows].sum(1) > 1]
    return theta


def predict(docs: DataFrame, keep: list[str], text: str, model: Model, lang_pred: str = "lang_pred", score: str = "score") -> DataFrame:
    """The kept columns, the predicted language and its share of the document; no shuffle."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # BUCKETS x languages floats
    if clash := {lang_pred.lower(), score.lower()} & {c.lower() for c in keep}:
        raise ValueError(f"columns {sorted(clash)} are in the input already")

    def label(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            column = batch.column(batch.num_columns - 1)
            spoken = pc.fill_null(pc.match_substring_regex(column, r"\pL"), False).to_numpy(zero_copy_only=False)
            names = np.full(len(column), UNDETERMINED, object)
            shares = np.zeros(len(column))
            if m.languages:
                for i, j, data, off in text_chunks(_prepared(column)):
                    theta = infer(m, data, off)
                    best = theta.argmax(1)
                    names[i:j] = np.where(spoken[i:j], np.array(m.languages, object)[best], UNDETERMINED)
                    shares[i:j] = np.where(spoken[i:j], np.clip(np.round(theta[np.arange(j - i), best], 6), 0, 1), 0)
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(names, pa.string()), pa.array(shares)], names=[*batch.schema.names[:-1], lang_pred, score])

    rows = docs.select(*(F.col(f"`{c}`") for c in keep), F.col(f"`{text}`").alias("__text"))
    schema = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in rows.schema.fields[:-1])
    return rows.mapInArrow(label, f"{schema}`{lang_pred}` string, `{score}` double")


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2
