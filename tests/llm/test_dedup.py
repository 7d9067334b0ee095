"""Near duplicates and repeated passages against brute force."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from bandwagon.llm import near_duplicates as nd
from bandwagon.llm import repeated_passages as rp
from bandwagon.llm._words import Words
from bandwagon.llm.queries import queries


def words_of(text):
    return (text or "").encode().split()


def brute_components(rows, k, percent=80):
    sets = {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets.setdefault(i, set()).add(frozenset(tuple(w[p : p + k]) for p in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else []))
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and any(x and y and 100 * len(x & y) >= percent * len(x | y) for x in sets[a] for y in sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (max(map(len, sets[i])), find(i)) for i in ids}


@pytest.mark.parametrize("k", [2, 5])
def test_components_equal_brute_force(documents, k):
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in nd.near_duplicates(documents, p=nd.Params(shingle=k)).collect()}
    want = brute_components([(r.doc_id, r.text) for r in documents.collect()], k)
    assert got == {i: (n, c, c == i) for i, (n, c) in want.items()}


def test_dense_group_of_near_copies(spark):
    """Edits of different strength around one text: many pairs lie close to the threshold on both sides."""
    rng = np.random.default_rng(5)
    base = [f"w{i}" for i in range(150)]
    rows = []
    for i in range(150):
        w = list(base)
        for p in rng.choice(150, rng.integers(0, 30), replace=False):
            w[p] = f"e{rng.integers(40)}"
        rows.append((i, " ".join(w)))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in nd.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), p=nd.Params(shingle=2)).collect()}
    assert got == brute_components(rows, 2)


def test_near_duplicates_hostile(hostile):
    out = nd.near_duplicates(hostile, p=nd.Params(shingle=2)).collect()
    assert len(out) == hostile.count()
    got = {r.doc_id: r for r in out}
    assert [got[i].component_id for i in (1, 2, 3)] == [1, 1, 1]
    assert (got[4].n_shingles, got[5].n_shingles, got[6].n_shingles) == (0, 0, 0)
    assert all(got[i].kept for i in (4, 5, 6))
    assert (got[8].component_id, got[8].kept) == (7, False)
    assert got[None].component_id is None
    assert got[None].kept
    assert nd.near_duplicates(hostile.limit(0)).count() == 0
    assert sorted(r.doc_id or 0 for r in nd.keep_first(hostile).collect()) == [0, 1, 4, 5, 6, 7, 9, 10, 10, 11, 12]
    assert nd.keep_first(hostile).columns == hostile.columns


def test_estimate_is_close_to_the_similarity(spark):
    from pyspark.sql import functions as F

    a, b = " ".join(f"w{i}" for i in range(400)), " ".join(f"w{i}" for i in range(40, 440))
    s = nd.signatures(spark.createDataFrame([(1, a), (2, b)], "doc_id long, text string"), F.col("doc_id"), F.col("text"), nd.Params(shingle=1)).cache()
    x, y = s.where("doc_id = 1").select(F.col("low").alias("l1"), F.col("high").alias("h1")), s.where("doc_id = 2").select("low", "high")
    got = x.crossJoin(y).select(nd.estimate(F.col("l1"), F.col("h1"), F.col("low"), F.col("high")).alias("e")).first().e
    assert abs(got - 360 / 440) < 0.12


def brute_repeats(rows, w):
    least = {}
    for i, t in rows:
        x = words_of(t)
        for p in range(len(x) - w + 1):
            key = tuple(x[p : p + w])
            least[key] = min(least.get(key, float("inf")), i if i is not None else float("inf"))
    out = []
    for i, t in rows:
        x = words_of(t)
        gone = [False] * len(x)
        for p in range(len(x) - w + 1):
            if least[tuple(x[p : p + w])] < (i if i is not None else float("inf")):
                gone[p : p + w] = [True] * w
        out.append((i, len(x), sum(gone), hashlib.sha256(b" ".join(a for a, g in zip(x, gone, strict=True) if not g)).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("w", [3, 13, 50])
def test_repeats_equal_brute_force(documents, w):
    got = sorted((tuple(r) for r in rp.report(documents, window=w).collect()), key=str)
    assert got == brute_repeats([(r.doc_id, r.text) for r in documents.collect()], w)


def test_repeats_hostile(hostile):
    rows = [(r.doc_id, r.text) for r in hostile.collect()]
    assert sorted((tuple(r) for r in rp.report(hostile).collect()), key=str) == brute_repeats(rows, 13)
    cut = rp.cut_repeats(hostile)
    assert cut.columns == hostile.columns
    texts = {r.doc_id: r.text for r in cut.collect()}
    assert texts[1] == rows[0][1]
    assert texts[2] == ""
    assert texts[3] == "extra" or texts[3].strip() == "extra"
    assert texts[4] is None
    assert texts[11].split() == [f"q{i}" for i in range(60)]
    assert rp.report(hostile.limit(0)).count() == 0


def flags_of(rows: pa.RecordBatch, words: Words, removed: np.ndarray) -> pa.RecordBatch:
    cuts = words.first.tolist()
    return pa.RecordBatch.from_arrays([rows.column(0), pa.array(["".join("x" if f else "." for f in removed[x:y]) for x, y in zip(cuts, cuts[1:], strict=False)])], names=["doc_id", "flags"])


@pytest.mark.parametrize("heavy", [0, 1, 2, rp.HEAVY])
def test_lengthened_prefixes_change_nothing(spark, documents, heavy):
    """Many small pieces, so that prefixes are heavy; each whole window is then dealt by itself."""
    narrow = documents.select("doc_id", "text").repartition(7)
    got = {r.doc_id: r.flags for r in rp.scan_repeats(narrow, "doc_id", "text", flags_of, "doc_id long, flags string", heavy=heavy).collect()}
    want = {r.doc_id: r.flags for r in rp.scan_repeats(narrow.coalesce(1), "doc_id", "text", flags_of, "doc_id long, flags string").collect()}
    assert got == want
    assert {i: f.count("x") for i, f in got.items()} == {i: gone for i, _, gone, _ in brute_repeats([(r.doc_id, r.text) for r in narrow.collect()], 13)}


@given(st.lists(st.tuples(st.lists(st.sampled_from(["a", "b", "aa", "c\u00e9"]), min_size=3, max_size=12), st.integers(0, 4), st.integers(0, 1)), min_size=1, max_size=8), st.integers(2, 3))
@settings(max_examples=150, deadline=None)
def test_deep_nodes_are_the_equal_windows(runs, window):
    texts, ids, scopes = [" ".join(w).encode() for w, _, _ in runs], np.array([i for _, i, _ in runs]), np.array([s for _, _, s in runs])
    for own in (None, scopes):
        run, least, many = rp.deep_nodes(texts, own, ids, np.zeros(len(runs), bool), window)
        keys = [(0 if own is None else s, *w[k : k + window], i, n) for n, (w, i, s) in enumerate(runs) for k in range(len(w) - window + 1)]
        assert run.tolist() == [k[-1] for k in keys]
        below = [{k[-2] for k in keys if k[:-2] == x[:-2]} for x in keys]
        assert least.tolist() == [min(b) for b in below]
        assert many.tolist() == [len(b) > 1 for b in below]


def test_both_ways_of_counting_and_scopes(spark):
    a = [f"a{i}" for i in range(20)]
    rows = [(1, " ".join(a), "x"), (2, " ".join(["b", *a]), "x"), (3, " ".join(a), "y"), (3, " ".join(a), "y"), (4, None, "y")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, host string")
    scan = lambda **k: sorted((r.doc_id, r.flags) for r in rp.scan_repeats(docs, "doc_id", "text", flags_of, "doc_id long, flags string", **k).collect())
    all_, none = "x" * 20, "." * 20
    assert scan() == [(1, none), (2, "." + all_), (3, all_), (3, all_), (4, "")]
    assert scan(least_stays=False) == [(1, all_), (2, "." + all_), (3, all_), (3, all_), (4, "")]
    assert scan(scope="host") == [(1, none), (2, "." + all_), (3, none), (3, none), (4, "")]
    assert scan(scope="host", least_stays=False) == [(1, all_), (2, "." + all_), (3, none), (3, none), (4, "")]


def test_maximal_repeats(spark):
    a, b = [f"a{i}" for i in range(30)], [f"b{i}" for i in range(20)]
    rows = [(1, " ".join(a)), (2, " ".join([*b, *a[5:25], *b[::-1]])), (3, " ".join(b))]
    got = sorted((r.doc_id, r.first_word, r.n_words, r.passage) for r in rp.repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == [(2, 20, 20, " ".join(a[5:25])), (3, 0, 20, " ".join(b))]


@given(st.lists(st.text(alphabet="ab \t\n\x0b\x0c\rÜ\x1c\xa0", max_size=40), min_size=1, max_size=6))
@settings(max_examples=150, deadline=None)
def test_words_are_those_of_the_pattern(texts):
    import re

    data = [t.encode() for t in texts]
    w = Words(np.frombuffer(b"".join(data), np.uint8), np.cumsum([0, *map(len, data)]))
    want = [re.findall(rb"[^\x20\x09-\x0D]+", d) for d in data]
    whole = b"".join(data)
    assert [whole[s:e] for s, e in zip(w.starts, w.ends, strict=True)] == [x for r in want for x in r]
    assert np.diff(w.first).tolist() == [len(r) for r in want]
    digests = w.digests()
    flat = [x for r in want for x in r]
    assert len(set(digests.tolist())) == len(set(flat))
    runs, bounds = w.runs(digests, 2)
    assert np.diff(bounds).tolist() == [max(len(r) - 1, 0) for r in want]
    assert len(set(runs.tolist())) == len({p for r in want for p in zip(r, r[1:], strict=False)})


def test_near_copy_classes_from_the_threshold_and_short_texts(spark, tmp_path):
    words = [f"w{i}" for i in range(104)]  # 100 shingles, of which the copy has 92: 92 of 108
    texts = {1: " ".join(words), 2: " ".join(words[:-8] + [f"x{i}" for i in range(8)]), 3: "three short words", 4: "three short words", 5: "other short words"}
    sets = {k: {tuple(w[i : i + 5]) for i in range(len(w) - 4)} for k, w in ((k, t.split()) for k, t in texts.items())}
    assert 0.8 <= len(sets[1] & sets[2]) / len(sets[1] | sets[2]) < 0.9
    spark.createDataFrame([*texts.items()], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r.doc_id: r.component_id for r in queries()["near_copy_classes"](spark, str(tmp_path)).collect()}
    assert got == {1: 1, 2: 1, 3: 3, 4: 3, 5: 5}
