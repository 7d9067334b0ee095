"""Merge dropout, language mixtures, quality rules, html, packing."""

from __future__ import annotations

import html as markup
import math
import random
import re
import time
from collections import Counter
from zlib import crc32

import numpy as np
import pytest
from pyspark.sql import functions as F

from bandwagon.llm import html_text, language_mixture, merge_dropout, packing, quality_rules
from bandwagon.llm._tables import written
from bandwagon.llm.queries import queries, vocabulary

PIECES = "piece_bpe_32k.model"
BPE = "byte_bpe_50k.json"


# merge dropout


def test_without_dropout_it_is_the_library(documents):
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=vocabulary(PIECES))
    p = merge_dropout.Pieces(vocabulary(PIECES))
    for r in documents.limit(30).collect():
        text = " ".join(r.text.split())
        if text:  # the library adds one leading space
            assert p.encode(" " + text, 0, dropout=0.0) == model.encode(text)


@pytest.mark.parametrize("text", ["", " ", "a\n\nb  c", "▁ mark ▁▁", "日本 ü \x00 \t end", "  x" * 50])
def test_round_trip_of_odd_texts(text):
    p = merge_dropout.Pieces(vocabulary(PIECES))
    for dropout in (0.0, 0.3, 1.0):
        p = merge_dropout.Pieces(vocabulary(PIECES))
        assert p.decode(p.encode(text, 1, 5, dropout)) == text


def test_vectorised_form_equals_the_plain_one(documents):
    p = merge_dropout.Pieces(vocabulary(PIECES))
    units = sorted({u for r in documents.limit(60).collect() for u in merge_dropout._UNIT.findall(r.text)} | {"▁", " ▁x", "日本", "a\0", "\n", "  two", "ü" * 30, "é" * 60})
    for dropout in (0.0, 0.1, 0.6, 1.0):
        assert p.segment_many(units, [7] * len(units), dropout) == [p.segment(u, 7, dropout) for u in units]


def test_keys_vary_and_repeat(documents):
    path = vocabulary(PIECES)
    run = lambda seed: {r.doc_id: r.ids for r in merge_dropout.encode_documents(documents, F.col("doc_id"), F.col("text"), path, seed).collect()}
    a, b, c = run(1), run(1), run(2)
    assert a == b
    assert sum(a[i] != c[i] for i in a) > 0.9 * len(a)
    back = {r.doc_id: r.text for r in merge_dropout.decode_documents(merge_dropout.encode_documents(documents, F.col("doc_id"), F.col("text"), path, 1), path).collect()}
    assert back == {r.doc_id: r.text for r in documents.collect()}


def test_every_occurrence_of_every_unit_has_its_own_draws():
    p = merge_dropout.Pieces(vocabulary(PIECES))
    text = " information processing of the internationalisation" * 40 + " x" * 60
    for _ in range(3):  # new, seen once and remembered
        for key in range(6):
            units = merge_dropout._UNIT.findall(text)
            plain = [p.segment(u, k, 0.1) for u, k in zip(units, merge_dropout.occurrence_keys(key, 5, len(units)).tolist(), strict=True)]
            assert p.encode(text, key, 5, 0.1) == [i for x in plain for i in x]
    ways = {u: set() for u in set(units)}
    for key in range(6):
        for u, k in zip(units, merge_dropout.occurrence_keys(key, 5, len(units)).tolist(), strict=True):
            ways[u].add(p.segment(u, k, 0.1))
    assert len(ways[" information"]) > 4 and len(ways[" internationalisation"]) > 10
    assert len({tuple(p.encode(" information", key, 5, 0.1)) for key in range(300)}) > 4


def test_a_word_has_many_forms_over_a_corpus_and_within_a_document(spark):
    """By the operator itself, at the default rate."""
    word = " internationalisation"
    docs = spark.createDataFrame([(i, word) for i in range(400)] + [(1000, word * 400)], "doc_id long, text string")
    p = merge_dropout.Pieces(vocabulary(PIECES))
    over, within = set(), []
    for r in merge_dropout.encode_documents(docs, F.col("doc_id"), F.col("text"), vocabulary(PIECES), 3).collect():
        if r.doc_id < 1000:
            over.add(tuple(r.ids))
        else:
            within = r.ids
    forms, text, start = set(), b"", 0
    for k, i in enumerate(within):  # where an occurrence ends, its bytes end
        text += p.bytes[i]
        if len(text) == len(word):
            forms.add(tuple(within[start : k + 1]))
            text, start = b"", k + 1
    assert len(over) > 20
    assert len(forms) > 20
    assert len(over & forms) > 5


def test_share_of_skips():
    p = merge_dropout.Pieces(vocabulary(PIECES))
    kept = sum(len(p.encode(" a", key, 1, 0.1)) == 1 for key in range(4000))
    assert abs(kept / 4000 - 0.9) < 0.02  # one candidate, taken nine times in ten


def test_dropout_skips_about_its_share():
    p = merge_dropout.Pieces(vocabulary(PIECES))
    text = " ".join(f"information{i} processing" for i in range(400))
    sizes = []
    for dropout in (0.0, 0.1, 0.5, 1.0):
        p = merge_dropout.Pieces(vocabulary(PIECES))
        sizes.append(len(p.encode(text, 0, 3, dropout)))
    assert sizes == sorted(sizes)
    assert sizes[-1] >= len(text.encode())


def test_merge_dropout_hostile(hostile):
    out = merge_dropout.round_trip(hostile, F.col("doc_id"), F.col("text"), vocabulary(PIECES)).collect()
    assert len(out) == hostile.count()
    assert all(r.lossless for r in out)


# language mixtures


def test_held_out_accuracy(spark, sf, documents):
    rows = {r.doc_id: r for r in queries()["op7_language_mixture"](spark, sf).collect()}
    truth = {r.doc_id: r.lang for r in documents.collect()}
    assert all(r.held_out == (crc32(str(i).encode()) % 4 == 2) for i, r in rows.items())
    held = [i for i, r in rows.items() if r.held_out]
    assert sum(rows[i].lang_pred == truth[i] for i in held) / len(held) > 0.9
    assert all(0 <= r.score <= 1 for r in rows.values())


def test_mixtures_select_their_languages(documents):
    model = language_mixture.train(documents, "text", "lang")
    texts = {r.lang: r.text for r in documents.where("n_chars > 1500").collect()}
    long = max(texts.values(), key=len)
    parts = [texts[x][:1500].lower().encode() for x in sorted(texts)[:2]]
    data = [parts[0] + b" " + parts[1], parts[0], long.lower().encode()]
    theta = language_mixture.infer(model, np.frombuffer(b"".join(data), np.uint8), np.cumsum([0, *map(len, data)]))
    assert (theta[0] > 0.2).sum() == 2
    assert theta[1].max() > 0.8
    assert theta.sum(1) == pytest.approx(1)


def plain_mixture(model, text):
    """The mixture of one text, word by word and n-gram by n-gram."""
    like = []
    for word in re.findall(rb"[A-Za-z\x80-\xff]+", text.lower().encode()):
        padded, logs = b" " + word + b" ", [0.0] * len(model.languages)
        for n in language_mixture.ORDERS:
            for at in range(len(padded) - n + 1):
                x = (int.from_bytes(padded[at : at + n], "little") + n) * 0x9E3779B1 % 2**32
                row = model.table[(x ^ x >> 15) % language_mixture.BUCKETS]
                logs = [a + float(b) for a, b in zip(logs, row, strict=True)]
        like.append([math.exp(max(v - max(logs), -30)) for v in logs])

    def em(theta):
        for _ in range(language_mixture.ROUNDS):
            sums = [0.0] * len(theta)
            for row in like:
                joint = [p * t for p, t in zip(row, theta, strict=True)]
                sums = [s + j / sum(joint) for s, j in zip(sums, joint, strict=True)]
            theta = [s / len(like) for s in sums]
        return theta, sum(math.log(sum(p * t for p, t in zip(row, theta, strict=True))) for row in like)

    theta, score = em([1 / len(model.languages)] * len(model.languages))
    active = set(range(len(theta)))
    while len(active) > 1:
        trial = active - {min(active, key=lambda k: (theta[k], k))}
        start = [max(t, 1e-6) if k in trial else 0.0 for k, t in enumerate(theta)]
        got, new = em([s / sum(start) for s in start])
        if new + 0.5 * math.log(max(len(like), 2)) < score:
            break
        active, theta, score = trial, got, new
    return theta


def test_mixtures_equal_a_plain_em(documents):
    model = language_mixture.train(documents, "text", "lang")
    texts = sorted((r.text for r in documents.select("text").collect() if r.text and 40 < len(r.text) < 700 and re.search("[A-Za-z]", r.text)), key=len)[::3][:25]
    texts += [texts[0] + " " + texts[-1], "x", "Über die Straße"]
    data = [t.lower().encode() for t in texts]
    theta = language_mixture.infer(model, np.frombuffer(b"".join(data), np.uint8), np.cumsum([0, *map(len, data)]))
    for t, got in zip(texts, theta, strict=True):
        assert got == pytest.approx(plain_mixture(model, t), abs=1e-5), t


def test_language_refusals(hostile, monkeypatch):
    model = language_mixture.train(hostile, "text", "lang")
    with pytest.raises(ValueError, match="already"):
        language_mixture.predict(hostile.withColumn("Score", F.lit(1)), ["doc_id", "Score"], "text", model)
    monkeypatch.setattr(language_mixture, "MOST_LANGUAGES", 2)
    with pytest.raises(ValueError, match="over 2"):
        language_mixture.train(hostile, "text", "lang")


def test_language_hostile(hostile):
    model = language_mixture.train(hostile, "text", "lang")
    out = {r.doc_id: r for r in language_mixture.predict(hostile, ["doc_id", "lang", "id"], "text", model).collect()}
    assert [out[i].lang_pred for i in (4, 5, 6)] == ["und"] * 3
    assert [out[i].score for i in (4, 5, 6)] == [0.0] * 3
    assert out[9].lang_pred in {"de", "en", "fr"}
    nothing = language_mixture.train(hostile.limit(0), "text", "lang")
    assert {r.lang_pred for r in language_mixture.predict(hostile, ["doc_id"], "text", nothing).collect()} == {"und"}
    with pytest.raises(ValueError, match="already"):
        language_mixture.predict(hostile.withColumn("score", F.lit(1)), ["doc_id", "score"], "text", model)


# quality rules


def test_measures_by_hand():
    text = "a b c a b c\n\na b c\nü # | x\n a b c\na b c".encode()
    assert quality_rules.measure(text) == (19, 19, 2, 1, 15)
    assert quality_rules.measure(b"") == (0, 0, 0, 0, 0)


def test_bad_hosts_fall_and_small_ones_are_shrunk(spark):
    good = " ".join(f"w{i}" for i in range(60))
    rows = [(i, good, f"h{i % 10}") for i in range(400)] + [(1000 + i, "short text", "bad") for i in range(60)] + [(1100 + i, good, "bad") for i in range(5)] + [(2000, "short", "small"), (2001, good, "small")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    out = {r.doc_id: r for r in quality_rules.judge(docs).collect()}
    assert not out[1100].base_failed
    assert not out[1100].kept
    assert out[0].kept
    assert out[2001].kept
    assert not out[2000].kept
    assert (out[1100].host_verdict, out[0].host_verdict) == ("rejected", "trusted")
    assert 0.1 < out[2001].host_rate_base < 0.5  # two documents, one bad: shrunk towards the others
    assert sorted(r.doc_id for r in quality_rules.keep_documents(docs).collect()) == sorted(i for i, r in out.items() if r.kept)


def test_watched_hosts_answer_for_all_rules(spark):
    good, noisy = " ".join(f"w{i}" for i in range(60)), " ".join(f"w{i}#&" for i in range(60))
    rows = [(100 * h + i, noisy if i < (1, 3, 20)[(h > 5) + (h == 9)] else good, f"h{h}") for h in range(10) for i in range(100)]
    out = {r.doc_id: r for r in quality_rules.judge(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert {r.host_verdict for i, r in out.items() if i < 600} == {"trusted"}
    assert {r.host_verdict for i, r in out.items() if i >= 900} == {"watched"}
    assert out[0].kept and not out[0].base_failed  # the same text: kept at a trusted host, not at a watched one
    assert not out[900].kept and not out[900].base_failed
    assert out[950].kept
    rates = [out[100 * h].host_rate_symbols for h in (0, 6, 9)]
    assert rates == sorted(rates) and 0.01 < rates[0] and rates[2] < 0.2  # shrunk towards the mean from both sides


def test_quality_hostile(hostile):
    out = quality_rules.judge(hostile)
    assert out.count() == hostile.count()
    rows = {r.doc_id: r for r in out.collect()}
    assert (rows[4].n_words, rows[4].base_failed) == (0, True)
    assert (rows[10].n_repeat_words, rows[10].kept) == (600, False)
    kept = quality_rules.keep_documents(hostile)
    assert kept.columns == hostile.columns
    assert sorted(r.doc_id or 0 for r in kept.collect()) == sorted(r.doc_id or 0 for r in out.where("kept").collect())
    assert quality_rules.judge(hostile.limit(0)).count() == 0


# html


def plain_article(page):
    found = re.search(r"<article>(.*?)</article>", page, re.S)[1]
    parts = [" ".join(markup.unescape(re.sub(r"<[^>]+>", "", x)).split()) for x in re.split(r"</?(?:p|h1|br)\b[^>]*>", found)]
    return "\n".join(x for x in parts if x)


def test_articles_of_all_pages(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r.page_id: r for r in html_text.main_text(pages).collect()}
    for r in pages.collect():
        assert got[r.page_id].text == plain_article(r.html)
        assert got[r.page_id].n_chars == len(got[r.page_id].text)
        assert got[r.page_id].url == r.url


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ("<body><nav>menu</nav><main><h1>T</h1><p>a<b>b</b> c<br>d<aside>no</aside><p>e</main><footer>f</footer>", "T\nab c\nd\ne"),
        ("<article>x &amp; y&nbsp;z<script>if (a</b>) '</p>'</script><form>q<input></form> <div class='ad banner'>buy</div>w</article>", "x & y z\nw"),
        ("<div class='cookie-notice'>ok<article><p>in</article>", "in"),
        ("<article><p>text<section id=comments><p>nice!</section></article>", "text"),
        ("<article><!-- <p>no</p> --><p title='a>b'>yes</p></article>", "yes"),
        ("<ARTICLE><P>Ä &#228; &eacute;</P></ARTICLE>", "Ä ä é"),
        ("<title>t</title><style>p{}</style>", ""),
        ("", ""),
        ("<article><p>a < b<p>c <1 d</article>", "a < b\nc <1 d"),
        ("<article><p class='x>never closed</p><p>rest</article>", "never closed\nrest"),
        ("<article>one<b>two</i></b></span>three</div><p>four</article>out", "onetwothree\nfour"),
        ("<nav>m<ul><li>x<article>in<p>side</article>after", "in\nside"),
        ("<article>text<!-- open to the end <p>no</article>", "text"),
        ("<article>text<script>never closed <p>no</article>", "text"),
        ("<article><?php echo 'x' ?>a<!DOCTYPE x>b</article>", "ab"),
    ],
)
def test_markup(page, text):
    assert "\n".join(t for z, t in html_text.blocks(page) if z == "main") == text


@pytest.mark.parametrize("unit", ['<a "', "<a '>", "<div>", "</b>", "<div></p>", "<nav><article>", "<!--", "<!", "<p class=\"x'>", "<title>", "<", "&#", "<p id='ad", "<svg></svg", "<a href=\"x\" ", "<article class="])
def test_hostile_pages_take_linear_time(unit):
    """Two megabytes of one thing; a search that starts again at each unit would take hours."""
    began = time.perf_counter()
    html_text.blocks(unit * (2_000_000 // len(unit)))
    assert time.perf_counter() - began < 20


def shares(pages, texts):
    """Precision and recall in words against the articles."""
    right = kept = wanted = 0
    for r in pages:
        want, got = Counter(plain_article(r.html).split()), Counter(texts[r.page_id].split())
        right, kept, wanted = right + (want & got).total(), kept + got.total(), wanted + want.total()
    return right / kept, right / wanted


def test_without_article_markup_the_host_array_decides(spark, sf, monkeypatch):
    """Ablation on the given pages with their articles and menus unmarked, and one more notice on all pages of a host."""
    notice = "this site uses small files to remember your choices and those of all other visitors"
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    plain = F.regexp_replace(F.regexp_replace("html", "<(/?)(article|nav|footer)>", "<$1div>"), '<div class="ad">', "<div>")
    plain = F.regexp_replace(plain, "<body>", f"<body><div>{notice}</div>")
    bare = written(pages.withColumn("html", plain).withColumn("url", F.lit("http://one.host/")), "bare")
    run = lambda: {r.page_id: r.text for r in html_text.main_text(bare).collect()}
    rows = pages.collect()
    found = run()
    with_array = shares(rows, found)
    assert not any(notice in t for t in found.values())
    monkeypatch.setattr(html_text, "COVERED_PERCENT", 1000)
    kept = run()
    without = shares(rows, kept)
    assert all(notice in t for t in kept.values())
    assert with_array[0] > without[0]
    monkeypatch.undo()
    own_hosts = written(pages.withColumn("html", plain), "own-hosts")
    assert shares(rows, {r.page_id: r.text for r in html_text.main_text(own_hosts).collect()})[1] > 0.9


def test_the_same_page_twice_is_one_witness(spark):
    body = " ".join(f"w{i}" for i in range(30))
    rows = [(1, "http://a.com/1", f"<div>{body}</div>"), (2, "http://a.com/2", f"<div>{body}</div>"), (3, "http://a.com/3", "<div>other words stand on this third page of it</div>")]
    got = {r.page_id: r.text for r in html_text.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1] == got[2] == body


def test_host_runs_decide_unmarked_pages(spark):
    menu, foot = "Home About us Contact and the whole menu of this site", "Copyright Example Corp all rights reserved worldwide since 1999"
    bodies = [" ".join(f"s{i}x{j}" for j in range(20)) for i in range(6)]
    rows = [(i, f"http://a.com/{i}", f"<body><div>{menu}</div><div>{bodies[i]}</div><div>{foot}</div>") for i in range(4)]
    rows += [(4, "http://b.org/1", f"<body><div>{menu}</div><div>{bodies[4]}</div>"), (5, None, None), (6, "x", ""), (7, "http://a.com/7", f"<nav>{menu}</nav><article><p>{foot}</article>")]
    got = {r.page_id: r.text for r in html_text.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert [got[i] for i in range(4)] == bodies[:4]
    assert got[4] == f"{menu}\n{bodies[4]}"  # one page of its host: nothing is repeated
    assert (got[5], got[6], got[7]) == ("", "", foot)


# packing


@pytest.mark.parametrize("seed", range(6))
def test_bins_are_valid_and_never_worse_than_best_fit(seed):
    rng = random.Random(seed)
    low, high, n = rng.choice([(1, 2047, 300), (300, 1100, 60), (600, 1100, 40), (1, 60, 3000), (500, 900, 31), (2048, 2048, 5)])
    counts = Counter(rng.randint(low, high) for _ in range(n))
    got = packing.complete_bins(counts)
    used = Counter()
    for times, filling in got.solution:
        assert sum(x * k for x, k in filling) <= 2048
        for x, k in filling:
            used[x] += k * times
    assert used == counts
    assert got.bins == sum(t for t, _ in got.solution)
    assert -(-sum(x * c for x, c in counts.items()) // 2048) <= got.least <= got.bins <= sum(t for t, _ in packing.best_fit(counts, 2048))


def test_search_beats_best_fit_where_it_can():
    counts = Counter([6, 5, 4, 3, 1, 1])  # best fit: 6+4, 5+3+1+1; and a case where it fails
    assert packing.complete_bins(counts, 10).bins == 2
    hard = Counter([44, 24, 24, 22, 21, 17, 8, 8, 6, 6])
    fit, found = sum(t for t, _ in packing.best_fit(hard, 61)), packing.complete_bins(hard, 61).bins
    assert (fit, found) == (4, 3)


def optimum(items, size):
    """The fewest bins, over all ways to put the items one by one into an open or a new bin."""
    seen = {}

    def go(k, free):
        if k == len(items):
            return 0
        key = (k, tuple(sorted(free)))
        if key not in seen:
            ways = [go(k + 1, [*free[:j], f - items[k], *free[j + 1 :]]) for j, f in enumerate(free) if f >= items[k] and f not in free[:j]]
            seen[key] = min([*ways, 1 + go(k + 1, [*free, size - items[k]])])
        return seen[key]

    return go(0, [])


@pytest.mark.parametrize("seed", range(60))
def test_search_finds_the_optimum_of_small_cases(seed):
    rng = random.Random(seed)
    size = rng.choice([20, 50, 61, 100])
    items = sorted((rng.randint(max(1, size // 9), size * 5 // 8) for _ in range(rng.randint(5, 11))), reverse=True)
    got = packing.complete_bins(Counter(items), size)
    assert got.bins == optimum(items, size)
    assert got.proven
    assert got.least <= got.bins


def test_packing_measures(spark, sf):
    rows = queries()["packing_measures"](spark, sf).collect()
    assert [r.name for r in rows] == ["documents", "pages", "conversations"]
    assert all(r.least <= r.bin_completion <= r.best_fit <= r.pieces for r in rows)
    assert all(r.proven for r in rows if r.least == r.bin_completion)


def test_lower_bound_by_hand():
    assert packing.lower_bound(Counter([6] * 5), 10) == 5  # the sum asks for 3 only
    assert packing.lower_bound(Counter([7, 7, 4, 4, 4]), 10) == 4  # no 4 fits beside a 7, and two share a sequence
    assert packing.lower_bound({}, 10) == 0


def test_pieces_and_places(spark, documents):
    from tokenizers import Tokenizer

    path = vocabulary(BPE)
    slow = Tokenizer.from_file(path)
    rows = packing.pack(documents, F.col("doc_id"), F.col("text"), path).collect()
    by = {}
    for r in rows:
        by.setdefault(r.doc_id, []).append(r)
    for d in documents.collect():
        ids = [*slow.encode(d.text or "", add_special_tokens=False).ids, 0]
        own = sorted(by[d.doc_id], key=lambda r: r.piece)
        assert [r.start for r in own] == list(np.cumsum([0, *(r.length for r in own)])[:-1])
        assert sum(r.length for r in own) == len(ids)
        assert all(r.length == 2048 for r in own[1:])
        for r in own:
            assert r.ids_crc32 == crc32(np.array(ids[r.start : r.start + r.length], "<u4"))
    filled = {}
    for r in rows:
        filled.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in filled.values():
        parts.sort()
        assert [o for o, _ in parts] == list(np.cumsum([0, *(n for _, n in parts)])[:-1])
        assert sum(n for _, n in parts) <= 2048
    assert len(filled) == -(-sum(r.length for r in rows) // 2048)
    assert {(r.sequences, r.least_sequences) for r in rows} == {(len(filled), len(filled))}


def test_packing_hostile(hostile):
    rows = packing.pack(hostile, F.col("doc_id"), F.col("text"), vocabulary(BPE)).collect()
    assert Counter(r.doc_id for r in rows if r.piece == 0) == Counter(r.doc_id for r in hostile.select("doc_id").collect())
    assert {r.length for r in rows if r.doc_id in (4, 5)} == {1}
    assert packing.pack(hostile.limit(0), F.col("doc_id"), F.col("text"), vocabulary(BPE)).count() == 0


@pytest.mark.parametrize("text", ["a <|endoftext|> b", "<|endoftext|><|endoftext|>", "x<|endoftext|", "  <|endoftext|>\n\n", "it's 12 ünï\t\r\n  ", "日本 \u2028 \x00"])
def test_ids_are_those_of_the_library(text):
    from tokenizers import Tokenizer

    want = Tokenizer.from_file(vocabulary(BPE)).encode(text, add_special_tokens=False).ids
    assert packing.encoder(vocabulary(BPE))(text).tolist() == want


def test_the_host_array_decides_on_links_inside_articles(spark):
    """A menu inside the article, which no name marks; prose that the articles share and links of one page stay."""
    menu = "<ul><li><a href='/'>Home</a></li><li><a href='/u'>About us</a><li> <a href='/c'>Contact and imprint</a></li></ul>"
    shared, own = "a passage of many words that two articles of this host share", "<p><a href='/{0}'>the source number {0} of page {0} stands here</a></p>"
    rows = [(i, f"http://a.com/{i}", f"<nav>n{i}</nav><article>{menu if i < 3 else ''}<h1>Title {i}</h1><p>{shared}</p>{own.format(i)}<p>See <a>the other words of one more link</a> there</p></article>") for i in range(4)]
    rows += [(9, "http://b.org/", f"<main>{menu}<p>only page</p></main>"), (10, "http://c.org/1", f"<main>{menu}</main>x"), (11, "http://c.org/2", f"<main>{menu}</main>y")]
    got = {r.page_id: r.text for r in html_text.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for i in range(4):
        assert got[i] == f"Title {i}\n{shared}\nthe source number {i} of page {i} stands here\nSee the other words of one more link there"
    assert got[9] == "Home\nAbout us\nContact and imprint\nonly page"  # one page of its host
    assert (got[10], got[11]) == ("", "")
