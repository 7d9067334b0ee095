"""The pipeline's stages, one after the other, against plain versions."""

from __future__ import annotations

import pytest

import corpus_pipeline
from bandwagon.llm import queries
from bandwagon.llm._tables import written
from tests.llm.test_dedup import brute_components, brute_repeats


@pytest.fixture(scope="module")
def stages(spark, sf, documents):
    out, docs = {"input": documents}, documents
    for name, f in corpus_pipeline.STAGES:
        docs = written(f(spark, docs, sf), name)
        out[name] = docs
    return out


def ids(df):
    return sorted(r.doc_id for r in df.select("doc_id").collect())


def test_columns_and_decisions(stages, documents):
    names = ["input", *(n for n, _ in corpus_pipeline.STAGES)]
    for name in names[:-1]:
        assert stages[name].columns == documents.columns
    sizes = [stages[n].count() for n in names[:-1]]
    assert sizes == sorted(sizes, reverse=True)
    assert sizes[1] > 0.5 * sizes[0]


def test_quality_stage(spark, sf, stages):
    judged = queries.queries()["op10_host_rules"](spark, sf)
    assert ids(stages["quality_rules"]) == ids(judged.where("kept"))


def test_near_copies_stage(stages):
    rows = [(r.doc_id, r.text) for r in stages["language_id"].collect()]
    assert ids(stages["minhash_near_dedup"]) == sorted(i for i, (_, c) in brute_components(rows, 5).items() if i == c)


def test_passages_stage(stages):
    rows = [(r.doc_id, r.text) for r in stages["minhash_near_dedup"].collect()]
    want = {i: n - gone for i, n, gone, _ in brute_repeats(rows, 13)}
    got = {r.doc_id: len(r.text.encode().split()) for r in stages["substring_dedup"].collect()}
    assert got == want
    assert all(r.n_chars == len(r.text) for r in stages["substring_dedup"].collect())


def test_packed_stage_and_run(spark, sf, stages):
    last = corpus_pipeline.STAGES[-1][0]
    assert ids(stages[last].where("piece = 0")) == ids(stages["substring_dedup"])
    key = ["doc_id", "piece", "start", "length", "ids_crc32"]
    assert sorted(map(tuple, corpus_pipeline.run(spark, sf).select(*key).collect())) == sorted(map(tuple, stages[last].select(*key).collect()))


def test_hostile_rows_pass_all_stages(spark, sf, hostile):
    docs = hostile
    for name, f in corpus_pipeline.STAGES:
        docs = written(f(spark, docs, sf), name)
    assert docs.count() > 0
    empty = hostile.limit(0)
    for name, f in corpus_pipeline.STAGES:
        empty = written(f(spark, empty, sf), name)
    assert empty.count() == 0


def test_registered_queries_have_oracles_where_sql_can():
    assert set(queries.oracle_sql()) <= set(queries.queries())


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_oracle(spark, sf, name):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    got = queries.queries()[name](spark, sf)
    cols = sorted(got.columns)
    want = con.execute(queries.oracle_sql()[name]).fetchall()
    names = [d[0] for d in con.description]
    assert sorted(names) == cols
    assert sorted(map(str, map(tuple, got.select(*cols).collect()))) == sorted(str(tuple(r[names.index(c)] for c in cols)) for r in want)
