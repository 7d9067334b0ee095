"""The registered queries of this subpackage, one for each operator, over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandwagon.llm import html_text, language_mixture, media_columns, merge_dropout, near_duplicates, packing, quality_rules, repeated_passages, shard_table, warc_fixity
from bandwagon.llm._tables import table, written

#: Training rows of a language at most (a hash sample of about that size).
TRAINING_ROWS = 5000


def vocabulary(name: str) -> str:
    from bandwagon import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_merge_dropout(spark: SparkSession, sf_dir: str) -> DataFrame:
    return merge_dropout.round_trip(table(spark, sf_dir, "documents"), F.col("doc_id"), F.col("text"), vocabulary("piece_bpe_32k.model"), seed=17)


def op2_merkle_fixity(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    records = pages.select(F.col("page_id").cast("long").alias("page_id"), warc_fixity.record_bytes(F.col("url"), F.col("html")).alias("record"))
    return warc_fixity.fixity_report(records, warc_fixity.damaged_copy(records))


def op3_bbit_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates.near_duplicates(table(spark, sf_dir, "documents"), p=near_duplicates.Params(shingle=2))


def near_copy_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near copies on five-word shingles from Jaccard 0.8, short texts as one shingle: each document's representative."""
    return near_duplicates.near_duplicates(table(spark, sf_dir, "documents"), p=near_duplicates.Params(shingle=5))


def op4_suffix_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_passages.report(table(spark, sf_dir, "documents"))


def op5_host_suffix_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.main_text(table(spark, sf_dir, "pages"))


def op6_shard_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    places = written(shard_table.lookup_table(spark, shard_table.shard_names()), "slots")
    return shard_table.place(table(spark, sf_dir, "documents").select("doc_id"), "doc_id", places).select("doc_id", "slot", "shard")


def op7_language_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text", "lang")
    out = language_mixture.held_out(F.col("doc_id"))
    model = language_mixture.train(docs.where(~F.coalesce(out, F.lit(True))), "text", "lang", TRAINING_ROWS, F.col("doc_id"))
    rows = docs.select("doc_id", F.coalesce(out, F.lit(False)).alias("held_out"), "text")
    return language_mixture.predict(rows, ["doc_id", "held_out"], "text", model)


def op8_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_columns.text_media(table(spark, sf_dir, "documents"), F.col("doc_id"), F.col("text"))


def op9_bin_completion(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), F.col("doc_id").cast("long"), F.col("text"), vocabulary("byte_bpe_50k.json"))


def packing_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best fit, bin completion and the lower bound on whole tables; lengths are a quarter of the bytes, cut to the sequence."""
    pieces = {"documents": "text", "pages": "html", "conversations": "text"}
    out = []
    for name, column in pieces.items():
        quarter = F.ceil(F.coalesce(F.octet_length(column), F.lit(0)) / 4)
        lengths = table(spark, sf_dir, name).select(F.least(F.greatest(quarter, F.lit(1)), F.lit(packing.SEQUENCE)).cast("int").alias("length"))
        histogram = {r.length: r.n for r in lengths.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most SEQUENCE rows
        found = packing.complete_bins(histogram)
        out.append((name, sum(histogram.values()), sum(n for n, _ in packing.best_fit(histogram, packing.SEQUENCE)), found.bins, found.least, found.proven))
    return spark.createDataFrame(out, "name string, pieces long, best_fit long, bin_completion long, least long, proven boolean")


def op10_host_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_merge_dropout, op2_merkle_fixity, op3_bbit_minhash, op4_suffix_trees, op5_host_suffix_array, op6_shard_table, op7_language_mixture, op8_media_columns, op9_bin_completion, op10_host_rules, near_copy_classes, packing_measures)}


#: Fixed value: a word in the patterns of the SQL below.
WORD = r"[^\x20\x09-\x0D]+"


def _slots_by_turns(shards: list[str], slots: int) -> list[str]:
    """The lookup table once more, by a plain loop, for the SQL check."""
    import hashlib

    def h(x: str) -> int:
        return int(hashlib.md5(x.encode()).hexdigest()[:8], 16)

    starts = [(h(s + "/offset") % slots, h(s + "/step") % (slots - 1) + 1) for s in shards]
    orders = [iter([(a + j * b) % slots for j in range(slots)]) for a, b in starts]
    owner: dict[int, str] = {}
    while len(owner) < slots:
        for s, order in zip(shards, orders, strict=True):
            if len(owner) < slots:
                owner[next(x for x in order if x not in owner)] = s
    return [owner[x] for x in range(slots)]


def oracle_sql() -> dict[str, str]:
    """DuckDB SQL for the queries that SQL can express."""
    r = quality_rules.Rules()
    hashed = "('0x' || substr(md5({}), 1, 8))::BIGINT"
    slots = ", ".join(f"({i}, '{s}')" for i, s in enumerate(_slots_by_turns(shard_table.shard_names(), shard_table.SLOTS)))
    page_hash = hashed.format("coalesce(page_id::VARCHAR, '')")
    rules = ("base", "symbols", "lines")
    spread = {k: f"sqrt(rate_{k} * (1 - rate_{k}) / (n + wt_{k} + 1))" for k in rules}
    rejected = " OR ".join(f"rate_{k} - {quality_rules.SURE} * {spread[k]} > least(greatest(m_{k} + {quality_rules.FAR} * sqrt(v_{k}), {r.least_rate}), {r.max_rate})" for k in rules)
    watched = " OR ".join(f"rate_{k} - {quality_rules.WATCH} * {spread[k]} > m_{k}" for k in rules)
    verdicts = ", ".join(f"(f_{k} + wt_{k} * m_{k}) / (n + wt_{k}) AS rate_{k}" for k in rules)
    weights = ", ".join(f"CASE WHEN v_{k} > 0 AND m_{k} > 0 AND m_{k} < 1 THEN greatest(m_{k} * (1 - m_{k}) / v_{k} - 1, 1.0) ELSE 1.0 END AS wt_{k}" for k in rules)
    moments = ", ".join(f"avg(f_{k} / n) AS m_{k}, var_pop(f_{k} / n) AS v_{k}" for k in rules)
    return {
        "op2_merkle_fixity": f"""
WITH rec AS (
  SELECT page_id, floor(page_id / {warc_fixity.PER_ARCHIVE})::BIGINT AS archive, {page_hash} % 97 AS pick,
         'WARC/1.1' || chr(13) || chr(10) || 'WARC-Type: resource' || chr(13) || chr(10) || 'WARC-Target-URI: ' || url || chr(13) || chr(10)
         || 'Content-Type: text/html' || chr(13) || chr(10) || 'Content-Length: ' || strlen(html) || chr(13) || chr(10) || chr(13) || chr(10) || html || chr(13) || chr(10) || chr(13) || chr(10) AS record
  FROM pages),
sized AS (SELECT page_id, archive, pick, strlen(record)::BIGINT AS rec_length, sha256(record) AS record_sha256, sha256(encode(record)[1:strlen(record) - 1]) AS cut_sha256 FROM rec)
SELECT page_id, archive, (row_number() OVER o - 1)::BIGINT AS ordinal,
       (sum(rec_length) OVER (PARTITION BY archive ORDER BY page_id, record_sha256 ROWS UNBOUNDED PRECEDING) - rec_length)::BIGINT AS rec_offset,
       rec_length, record_sha256, CASE WHEN pick IN (5, 7) THEN 'damaged' WHEN pick = 11 THEN 'missing' ELSE 'intact' END AS status
FROM sized WINDOW o AS (PARTITION BY archive ORDER BY page_id, record_sha256)
UNION ALL SELECT page_id, archive, NULL, NULL, rec_length - 1, cut_sha256, 'extra' FROM sized WHERE pick = 13""",
        "op3_bbit_minhash": f"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{WORD}') AS w FROM documents),
sh AS (
  SELECT DISTINCT doc_id, w[i] || ' ' || w[i + 1] AS s FROM (SELECT doc_id, w, unnest(generate_series(1, len(w) - 1)) AS i FROM d WHERE len(w) >= 2)
  UNION ALL SELECT doc_id, w[1] FROM d WHERE len(w) = 1),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY 1),
common AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS (SELECT x, y FROM common JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * c >= 80 * (nx.n + ny.n - c)),
edges AS (SELECT x, y FROM links UNION ALL SELECT y, x FROM links),
reach(doc_id, r) AS (SELECT doc_id, doc_id FROM d UNION SELECT e.y, reach.r FROM reach JOIN edges e ON e.x = reach.doc_id)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, c.component_id, c.component_id = d.doc_id AS kept
FROM d LEFT JOIN n USING (doc_id) JOIN (SELECT doc_id, min(r) AS component_id FROM reach GROUP BY 1) c USING (doc_id)""",
        "op4_suffix_trees": f"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '{WORD}') AS w FROM documents),
win AS (SELECT doc_id, p, array_to_string(w[p:p + 12], ' ') AS s FROM (SELECT doc_id, w, unnest(generate_series(1, len(w) - 12)) AS p FROM d WHERE len(w) >= 13)),
hit AS (SELECT doc_id, p FROM (SELECT doc_id, p, min(doc_id) OVER (PARTITION BY s) AS least FROM win) WHERE least < doc_id),
gone AS (SELECT DISTINCT doc_id, unnest(generate_series(p, p + 12)) AS i FROM hit),
kept AS (SELECT d.doc_id, string_agg(d.x, ' ' ORDER BY d.i) AS t FROM (SELECT doc_id, unnest(w) AS x, unnest(generate_series(1, len(w))) AS i FROM d) d ANTI JOIN gone g ON g.doc_id = d.doc_id AND g.i = d.i GROUP BY 1)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(g.n, 0)::BIGINT AS n_removed, sha256(coalesce(k.t, '')) AS kept_sha256
FROM d LEFT JOIN (SELECT doc_id, count(*) AS n FROM gone GROUP BY 1) g USING (doc_id) LEFT JOIN kept k USING (doc_id)""",
        "op6_shard_table": f"""
SELECT doc_id, slot, shard FROM (SELECT doc_id, ({hashed.format("coalesce(doc_id::VARCHAR, '')")} % {shard_table.SLOTS})::INTEGER AS slot FROM documents)
JOIN (VALUES {slots}) AS t(slot, shard) USING (slot)""",
        "op10_host_rules": f"""
WITH d AS (SELECT doc_id, source, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '{WORD}') AS w, list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '{WORD}')) AS l FROM documents),
win AS (SELECT doc_id, i, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] AS s FROM (SELECT doc_id, w, unnest(generate_series(1, len(w) - 2)) AS i FROM d WHERE len(w) >= 3)),
rep AS (SELECT doc_id, count(*) AS n FROM (SELECT DISTINCT doc_id, unnest(generate_series(i, i + 2)) AS i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, s) AS c FROM win) WHERE c > 1) GROUP BY 1),
m AS (
  SELECT doc_id, source, len(w)::BIGINT AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars,
         len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols, (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines, coalesce(rep.n, 0)::BIGINT AS n_repeat_words
  FROM d LEFT JOIN rep USING (doc_id)),
f AS (SELECT *, n_words < {r.min_words} OR 100 * n_repeat_words > {r.max_repeat_percent} * n_words AS base_failed, 100 * n_symbols > {r.max_symbol_percent} * word_chars AS symbols_failed, n_dup_lines > {r.max_dup_lines} AS lines_failed FROM m),
h AS (SELECT source, count(*)::DOUBLE AS n, sum(base_failed::INT)::DOUBLE AS f_base, sum(symbols_failed::INT)::DOUBLE AS f_symbols, sum(lines_failed::INT)::DOUBLE AS f_lines FROM f GROUP BY 1),
prior AS (SELECT {moments} FROM h),
s AS (SELECT *, {verdicts} FROM (SELECT * FROM h, (SELECT *, {weights} FROM prior))),
v AS (SELECT *, CASE WHEN {rejected} THEN 'rejected' WHEN {watched} THEN 'watched' ELSE 'trusted' END AS verdict FROM s)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND verdict <> 'rejected' AND (verdict <> 'watched' OR NOT (symbols_failed OR lines_failed)) AS kept,
       verdict AS host_verdict, round(rate_base, 6) AS host_rate_base, round(rate_symbols, 6) AS host_rate_symbols, round(rate_lines, 6) AS host_rate_lines
FROM f JOIN v ON f.source IS NOT DISTINCT FROM v.source""",
    }
