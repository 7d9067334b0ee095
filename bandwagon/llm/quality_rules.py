"""Host-level quality rules.

Each document is measured against simple rules.  Rule failures are added up by host
(the source of a document), and each host's failure rates are shrunk with a beta prior that
is fitted to all hosts by moments.  The prior also sets the limits, so hosts are compared with each other:

* ``rejected``: for some rule the rate lies surely (SURE posterior standard deviations) over the limit,
  which is FAR prior standard deviations above the mean of all hosts, within [least_rate, max_rate].  All
  its documents go.
* ``watched``: for some rule the rate lies over the mean of all hosts by WATCH posterior standard
  deviations.  Its documents are held to all rules, not only to the base rule.
* ``trusted``: any other host.

Defined results: null or empty text has no words and fails the word rule; a null host is
a host of its own; repeated rows are measured and counted one by one; an empty table
gives an empty table; extra columns pass through untouched.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bandwagon.llm._tables import written
from bandwagon.llm._words import row_texts, text_chunks

#: Characters that count as symbols, and white space between words.
SYMBOLS = b"#*$%&|<>"
WHITE = b" \t\n\x0b\x0c\r"

#: Posterior standard deviations by which a rejected host's rate exceeds the limit, and a watched one's the mean.
SURE, WATCH = 2.0, 1.0
#: Prior standard deviations from the mean of all hosts to the limit.
FAR = 3.0

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


@dataclass(frozen=True)
class Rules:
    """A document fails the base rule if it has few words or is mostly repeated windows, the others by its symbols or repeated lines.

    A host is never rejected for a rate below ``least_rate``, and always for one that is surely over ``max_rate``.
    """

    min_words: int = 50
    max_repeat_percent: int = 50
    max_symbol_percent: int = 10
    max_dup_lines: int = 3
    least_rate: float = 0.25
    max_rate: float = 0.5


def measure(text: bytes) -> tuple[int, int, int, int, int]:
    """Words, code points in words, symbols, repeated lines, words in repeated 3-word windows."""
    words = text.split()
    n = len(words)
    inked = text.translate(None, WHITE)
    chars = len(inked) if inked.isascii() else len(inked.decode("utf-8", "replace"))
    symbols = len(text) - len(text.translate(None, SYMBOLS))
    lines = [x for x in text.split(b"\n") if x.strip()]
    repeated = 0
    windows = list(zip(words, words[1:], words[2:], strict=False))
    seen = set(windows)
    if len(seen) < len(windows):
        found: set = set()
        twice: set = set()
        for w in windows:
            (twice if w in found else found).add(w)
        end = 0
        for i, w in enumerate(windows):
            if w in twice:
                repeated += i + 3 - max(end, i)
                end = i + 3
    return n, chars, symbols, len(lines) - len(set(lines)), repeated


def _measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [measure(t) for _, _, data, off in text_chunks(batch.column(batch.num_columns - 1)) for t in row_texts(data, off)]
        cols = list(zip(*rows, strict=True)) or [[] for _ in MEASURES]
        yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *(pa.array(c, pa.int64()) for c in cols)], names=[*batch.schema.names[:-1], *MEASURES])


def measures(docs: DataFrame, keep: list[Column], text: Column) -> DataFrame:
    """The kept columns and the five measures of each row's whole text."""
    narrow = docs.select(*keep, text.alias("__text"))
    names = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in narrow.schema.fields[:-1])
    return narrow.mapInArrow(_measured, names + "".join(f", {m} long" for m in MEASURES))


def base_failed(r: Rules) -> Column:
    return (F.col("n_words") < r.min_words) | (100 * F.col("n_repeat_words") > r.max_repeat_percent * F.col("n_words"))


def rule_failures(r: Rules) -> dict[str, Column]:
    return {
        "base": base_failed(r),
        "symbols": 100 * F.col("n_symbols") > r.max_symbol_percent * F.col("word_chars"),
        "lines": F.col("n_dup_lines") > r.max_dup_lines,
    }


VERDICTS = ("trusted", "watched", "rejected")


def host_verdicts(measured: DataFrame, host: str, r: Rules) -> DataFrame:
    """One row per host: documents, failures by rule, shrunk rates and the verdict.

    The hot host is harmless: counts are added up before the shuffle.
    """
    rules = rule_failures(r)
    per_host = measured.groupBy(host).agg(F.count(F.lit(1)).alias("n"), *(F.sum(c.cast("long")).alias(f"f_{k}") for k, c in rules.items()))
    rates = [c for k in rules for c in (F.avg(F.col(f"f_{k}") / F.col("n")).alias(f"m_{k}"), F.var_pop(F.col(f"f_{k}") / F.col("n")).alias(f"v_{k}"))]
    prior = per_host.agg(*rates)
    out = per_host.crossJoin(F.broadcast(prior))  # one row on the right
    rejected = watched = F.lit(False)
    for k in rules:
        m, v = F.col(f"m_{k}"), F.col(f"v_{k}")
        fits = (v > 0) & (m > 0) & (m < 1)
        weight = F.when(fits, F.greatest(m * (1 - m) / F.when(v > 0, v) - 1, F.lit(1.0))).otherwise(F.lit(1.0))
        out = out.withColumn(f"rate_{k}", (F.col(f"f_{k}") + weight * m) / (F.col("n") + weight))
        p = F.col(f"rate_{k}")
        spread = F.sqrt(p * (1 - p) / (F.col("n") + weight + 1))
        limit = F.least(F.greatest(m + FAR * F.sqrt(v), F.lit(r.least_rate)), F.lit(r.max_rate))
        rejected = rejected | (p - SURE * spread > limit)
        watched = watched | (p - WATCH * spread > m)
    verdict = F.when(rejected, VERDICTS[2]).when(watched, VERDICTS[1]).otherwise(VERDICTS[0])
    return out.select(host, "n", *(f"f_{k}" for k in rules), *(f"rate_{k}" for k in rules), verdict.alias("verdict"))


#: Up to so many hosts are broadcast; more are joined by a shuffle that AQE can split.
BROADCAST_HOSTS = 50_000


def with_hosts(rows: DataFrame, host: str, verdicts: DataFrame, columns: list[str]) -> DataFrame:
    """rows with ``columns`` of their host's line of verdicts, prefixed by two underscores.  The host is the first column of verdicts."""
    lines = verdicts.select(F.col(verdicts.columns[0]).alias("__host"), *(F.col(c).alias(f"__{c}") for c in columns))
    few = verdicts.count() <= BROADCAST_HOSTS
    return rows.join(F.broadcast(lines) if few else lines, F.col(host).eqNullSafe(F.col("__host")), "left").drop("__host")


def stays(r: Rules) -> Column:
    """Whether a measured document with its host's ``__verdict`` is kept."""
    any_rule = F.lit(False)
    for failed in rule_failures(r).values():
        any_rule = any_rule | failed
    return ~base_failed(r) & F.when(F.col("__verdict") == VERDICTS[2], False).when(F.col("__verdict") == VERDICTS[1], ~any_rule).otherwise(True)


def judge(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", host: str = "source", r: Rules = Rules()) -> DataFrame:
    """doc_id, the measures, base_failed, kept, and the host's verdict and shrunk rates (six decimals); one row per row of docs."""
    measured = written(measures(docs, [F.col(doc_id).alias("doc_id"), F.col(host).alias("__source")], F.col(text)), "measures")
    verdicts = written(host_verdicts(measured, "__source", r), "hosts")
    rates = [f"rate_{k}" for k in rule_failures(r)]
    out = with_hosts(measured, "__source", verdicts, ["verdict", *rates]).withColumn("base_failed", base_failed(r))
    return out.select("doc_id", *MEASURES, "base_failed", stays(r).alias("kept"), F.col("__verdict").alias("host_verdict"), *(F.round(f"__{c}", 6).alias(f"host_{c}") for c in rates))


def keep_documents(docs: DataFrame, text: str = "text", host: str = "source", r: Rules = Rules()) -> DataFrame:
    """The rows of docs that pass the base rule and what their host's verdict asks of them; the columns stay.

    Measuring twice is cheaper than writing all texts: the first pass keeps three flags per row.
    """
    narrow = measures(docs, [F.col(host).alias("__source")], F.col(text))
    verdicts = written(host_verdicts(narrow, "__source", r), "hosts")
    cols = docs.columns
    ids = docs.select(*(F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(cols)))
    measured = measures(ids, [F.col(f"c{i}") for i in range(len(cols))], F.col(f"c{cols.index(text)}"))
    good = with_hosts(measured.where(~base_failed(r)), f"c{cols.index(host)}", verdicts, ["verdict"]).where(stays(r))
    return good.select(*(F.col(f"c{i}").alias(c) for i, c in enumerate(cols)))
