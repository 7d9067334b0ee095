"""Registration of queries, and SQL building blocks that the oracles share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from bandwagon.functions.hashing import PRIME, AffineFamily

Query = Callable[[SparkSession, str], DataFrame]


class Registry:
    def __init__(self) -> None:
        self.queries: dict[str, Query] = {}
        self.sql: dict[str, str] = {}

    def __call__(self, name: str, sql: str | None = None) -> Callable[[Query], Query]:
        def add(f: Query) -> Query:
            if name in self.queries:
                raise ValueError(f"{name} is there already")
            self.queries[name] = f
            if sql is not None:
                self.sql[name] = sql
            return f

        return add


def md5_sql(text: str, digits: int = 8) -> str:
    return f"('0x' || substr(md5({text}), 1, {digits}))::BIGINT"


#: The categorical items of the method queries: parts, four attributes, the brand held out as truth.
PART_ITEMS = """it AS MATERIALIZED (
  SELECT p_partkey AS item_id, ['type=' || p_type, 'size=' || p_size, 'name=' || p_name, 'price=' || floor(p_retailprice / 100)::BIGINT] AS tokens, p_brand AS truth FROM part),
ia AS MATERIALIZED (SELECT item_id, unnest(range(0, 4))::INTEGER AS pos, unnest(tokens) AS token FROM it)"""
PART_M = 4


def seeds_sql(k: int, seed: int = 1) -> str:
    order = md5_sql(f"'{seed}:' || item_id", 15)
    return f"""seeds AS MATERIALIZED (SELECT item_id, (row_number() OVER (ORDER BY {order}, item_id) - 1)::INTEGER AS cluster_id FROM it QUALIFY cluster_id < {k}),
mode_0 AS MATERIALIZED (SELECT cluster_id, pos, token FROM seeds JOIN ia USING (item_id))"""


def distances_sql(pairs: str, modes: str, m: int) -> str:
    """item_id, cluster_id, distance over given pairs."""
    return f"""(SELECT p.item_id, p.cluster_id, ({m} - coalesce(h.n, 0))::INTEGER AS distance FROM {pairs} p LEFT JOIN
  (SELECT a.item_id, o.cluster_id, count(*) AS n FROM ia a JOIN {modes} o ON a.pos = o.pos AND a.token IS NOT DISTINCT FROM o.token GROUP BY 1, 2) h USING (item_id, cluster_id))"""


def best_sql(pairs: str, modes: str, m: int, old: str | None = None) -> str:
    d = distances_sql(pairs, modes, m)
    if not old:
        return f"SELECT item_id, cluster_id, distance FROM {d} QUALIFY row_number() OVER (PARTITION BY item_id ORDER BY distance, cluster_id) = 1"
    return f"SELECT d.item_id, d.cluster_id, d.distance FROM {d} d JOIN {old} l ON l.item_id = d.item_id QUALIFY row_number() OVER (PARTITION BY d.item_id ORDER BY d.distance, (d.cluster_id <> l.cluster_id)::INT, d.cluster_id) = 1"


def update_sql(labels: str, old: str) -> str:
    """Majority by attribute, ties to the smallest value; clusters without items keep the old mode."""
    return f"""SELECT cluster_id, pos, token FROM (SELECT cluster_id, pos, token, count(*) AS n FROM ia JOIN {labels} USING (item_id) GROUP BY 1, 2, 3) QUALIFY row_number() OVER (PARTITION BY cluster_id, pos ORDER BY n DESC, token) = 1
  UNION ALL SELECT cluster_id, pos, token FROM {old} WHERE cluster_id NOT IN (SELECT cluster_id FROM {labels})"""


def signature_sql(n: int, seed: int = 1, source: str = "ia") -> str:
    values = ", ".join(f"({i}, {a}, {b})" for i, (a, b) in enumerate(AffineFamily(n, seed).parameters()))
    return f"""fam(i, a, b) AS (VALUES {values}),
base AS MATERIALIZED (SELECT item_id, {md5_sql("token")} % {PRIME} AS x FROM {source} WHERE token IS NOT NULL),
sig AS MATERIALIZED (SELECT item_id, i, min((a::BIGINT * x + b) % {PRIME}) AS v FROM base, fam GROUP BY 1, 2)"""


def bands_sql(rows: int) -> str:
    return f"""br AS MATERIALIZED (SELECT item_id, (i // {rows})::INTEGER AS band, {md5_sql("string_agg(v::VARCHAR, ',' ORDER BY i)", 15)} AS bucket FROM sig GROUP BY item_id, i // {rows})"""


ALL_PAIRS = "(SELECT it.item_id, s.cluster_id FROM it, (SELECT DISTINCT cluster_id FROM mode_0) s)"


def shortlist_sql(labels: str, own: str | None = None) -> str:
    """Clusters in an item's buckets, and its own one (by ``own``, which defaults to the labels in the buckets)."""
    return f"(SELECT DISTINCT b.item_id, x.cluster_id FROM br b JOIN (SELECT DISTINCT band, bucket, cluster_id FROM br JOIN {labels} USING (item_id)) x ON x.band = b.band AND x.bucket = b.bucket UNION SELECT item_id, cluster_id FROM {own or labels})"


def blocked_sql(passes: int, k: int, bands: int, rows: int, blocks: int) -> str:
    """clustering_sql with labels that are refreshed from block to block: label_1 .. label_T."""
    block = f"{md5_sql('item_id::VARCHAR')} % {blocks}"
    parts = [PART_ITEMS, seeds_sql(k), f"label_0 AS MATERIALIZED ({best_sql(ALL_PAIRS, 'mode_0', PART_M)})", signature_sql(bands * rows), bands_sql(rows)]
    for t in range(1, passes + 1):
        parts.append(f"mode_{t} AS MATERIALIZED ({update_sql(f'label_{t - 1}', f'mode_{t - 1}')})")
        now = f"label_{t - 1}"
        for j in range(blocks):
            name = f"label_{t}" if j == blocks - 1 else f"label_{t}_{j}"
            own = f"(SELECT * FROM {shortlist_sql(now, f'label_{t - 1}')} WHERE {block} = {j})"
            parts.append(f"{name} AS MATERIALIZED (SELECT * FROM {now} WHERE {block} <> {j} UNION ALL SELECT * FROM ({best_sql(own, f'mode_{t}', PART_M, f'label_{t - 1}')}))")
            now = name
    return "WITH " + ",\n".join(parts)


def voted_sql(passes: int, k: int, bands: int, rows: int, sample: int, seed: int = 1) -> str:
    """clustering_sql after a seed pass in which only one of ``sample`` items looks at all seeds, and others at those of their buckets."""
    drawn = f"{md5_sql(f"'{seed}/' || item_id")} % {sample}"
    near = "(SELECT DISTINCT b.item_id, x.cluster_id FROM br b JOIN (SELECT DISTINCT band, bucket, cluster_id FROM br JOIN first USING (item_id)) x USING (band, bucket))"
    met = f"met AS MATERIALIZED (SELECT * FROM {near} WHERE {drawn} <> 0)"
    alone = f"(SELECT * FROM {ALL_PAIRS} WHERE {drawn} <> 0 AND item_id NOT IN (SELECT item_id FROM met))"
    parts = [PART_ITEMS, seeds_sql(k), signature_sql(bands * rows), bands_sql(rows), f"first AS MATERIALIZED ({best_sql(f'(SELECT * FROM {ALL_PAIRS} WHERE {drawn} = 0)', 'mode_0', PART_M)})", met]
    parts.append(f"label_0 AS MATERIALIZED (SELECT * FROM first UNION ALL ({best_sql('met', 'mode_0', PART_M)}) UNION ALL ({best_sql(alone, 'mode_0', PART_M)}))")
    for t in range(1, passes + 1):
        parts.append(f"mode_{t} AS MATERIALIZED ({update_sql(f'label_{t - 1}', f'mode_{t - 1}')})")
        parts.append(f"label_{t} AS MATERIALIZED ({best_sql(f'(SELECT * FROM {shortlist_sql(f"label_{t - 1}")})', f'mode_{t}', PART_M, f'label_{t - 1}')})")
    return "WITH " + ",\n".join(parts)


def clustering_sql(passes: int, k: int, bands: int = 0, rows: int = 0, items: str = PART_ITEMS, m: int = PART_M) -> str:
    """CTEs of the seed pass and some passes: label_0 .. label_T and mode_0 .. mode_T. bands = 0: exhaustive."""
    parts = [items, seeds_sql(k), f"label_0 AS MATERIALIZED ({best_sql(ALL_PAIRS, 'mode_0', m)})"]
    if bands:
        parts += [signature_sql(bands * rows), bands_sql(rows)]
    for t in range(1, passes + 1):
        parts.append(f"mode_{t} AS MATERIALIZED ({update_sql(f'label_{t - 1}', f'mode_{t - 1}')})")
        if bands:
            parts.append(f"cand_{t} AS MATERIALIZED (SELECT * FROM {shortlist_sql(f'label_{t - 1}')})")
        parts.append(f"label_{t} AS MATERIALIZED ({best_sql(f'cand_{t}' if bands else ALL_PAIRS, f'mode_{t}', m, f'label_{t - 1}')})")
    return "WITH " + ",\n".join(parts)
