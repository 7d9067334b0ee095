"""Extensions of the method, the experiment workloads, sources and Python functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandwagon.catalog.base import PART_ITEMS, Registry, bands_sql, clustering_sql, md5_sql, signature_sql
from bandwagon.catalog.method import B, BASKET_SQL, K, ROWS, TOPIC, WORDS, baskets, bucketed, part_items, presence, seeded
from bandwagon.functions import distance as D
from bandwagon.functions import hashing as H
from bandwagon.functions import udfs
from bandwagon.operators import assign, centroids, index, metrics, textprep
from bandwagon.operators import items as I
from bandwagon.plans.clustering import ClusterModel, ExhaustiveClustering, ShortlistClustering
from bandwagon.plans.problem import Mixed, Numeric, Presence
from bandwagon.plans import workloads
from bandwagon.sources import planted_source, tables
from bandwagon.sources.tables import scratch, table, written

R = Registry()

STAR_JOIN = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey JOIN part ON p_partkey = l_partkey JOIN supplier ON s_suppkey = l_suppkey JOIN (SELECT n_nationkey AS sk, n_name AS sn FROM nation) ON sk = s_nationkey"
STAR_TOKENS = "['flag=' || l_returnflag, 'status=' || l_linestatus, 'quantity=' || floor(l_quantity / 10)::BIGINT, 'discount=' || round(l_discount * 100)::INT, 'tax=' || round(l_tax * 100)::INT, 'year=' || year(l_shipdate), 'month=' || month(l_shipdate), 'orderstatus=' || o_orderstatus, 'priority=' || o_orderpriority, 'segment=' || c_mktsegment, 'brand=' || p_brand, 'type=' || p_type, 'size=' || floor(p_size / 10)::BIGINT, 'suppliernation=' || sn]"


def star_items(spark: SparkSession, d: str) -> DataFrame:
    lines = table(spark, d, "lineitem").withColumn("item_id", I.line_number())
    rows = I.star_rows(lines, *(table(spark, d, t) for t in ("orders", "customer", "nation", "region", "part", "supplier")))
    return I.categorical_items(rows, I.star_spec(F.col("item_id")))


def star_clusters(spark: SparkSession, d: str) -> DataFrame:
    """Order lines joined with their dimensions, clustered by shortlists: item_id, cluster_id, distance."""
    return ShortlistClustering(100, bands=10, rows=3, max_iter=4).fit(star_items(spark, d)).labels


STAR = f"""it AS MATERIALIZED (SELECT l_orderkey * {I.LINES} + rn AS item_id, tokens, truth FROM (SELECT l_orderkey, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice) AS rn, {STAR_TOKENS} AS tokens, n_name AS truth FROM {STAR_JOIN})),
ia AS MATERIALIZED (SELECT item_id, unnest(range(0, 14))::INTEGER AS pos, unnest(tokens) AS token FROM it)"""


@R("star_items", f"WITH {STAR} SELECT item_id, tokens, 14 AS width, truth FROM it")
def _(spark, d):
    return star_items(spark, d)


@R("star_clusters", f"{clustering_sql(4, 100, 10, 3, STAR, 14)} SELECT item_id, cluster_id, distance FROM label_4")
def _(spark, d):
    return star_clusters(spark, d)


@R("star_exhaustive", f"{clustering_sql(2, 60, 0, 0, STAR, 14)} SELECT item_id, cluster_id, distance FROM label_2")
def _(spark, d):
    return ExhaustiveClustering(60, max_iter=2).fit(star_items(spark, d)).labels


@R("coded_items", f"WITH {PART_ITEMS} SELECT count(*) AS items, 0::BIGINT AS collisions FROM it")
def _(spark, d):
    items = part_items(spark, d)
    return I.coded(items).agg(F.count(F.lit(1)).alias("items")).crossJoin(I.code_collisions(items).agg(F.count(F.lit(1)).alias("collisions")))


def vectors(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "embeddings")
    return e.select(F.col("vec_id").alias("item_id"), F.transform("embedding", lambda x: x.cast("double")).alias("tokens"), F.col("label").cast("string").alias("truth"))


VEC = "ve AS MATERIALIZED (SELECT vec_id AS item_id, embedding::DOUBLE[64] AS v, label FROM embeddings), mo AS MATERIALIZED (SELECT item_id::INTEGER AS cluster_id, v AS q FROM ve WHERE item_id < 10)"
VEC_BEST = "be AS MATERIALIZED (SELECT item_id, cluster_id, d FROM (SELECT item_id, cluster_id, list_sum(list_transform(range(1, 65), lambda i: (v[i] - q[i]) * (v[i] - q[i]))) AS d FROM ve, mo) QUALIFY row_number() OVER (PARTITION BY item_id ORDER BY d, cluster_id) = 1)"


@R("mean_assign", f"WITH {VEC}, {VEC_BEST} SELECT item_id, cluster_id, round(d, 6) AS distance FROM be")
def _(spark, d):
    v = vectors(spark, d)
    modes = v.where("item_id < 10").select(F.col("item_id").cast("int").alias("cluster_id"), F.col("tokens").alias("mode"))
    return Numeric().full_search(v, modes, None).withColumn("distance", F.round("distance", 6))


@R("mean_update", f"WITH {VEC}, {VEC_BEST} SELECT cluster_id, i::INTEGER AS pos, round(avg(v[i + 1]), 6) + 0.0 AS x FROM (SELECT cluster_id, v, unnest(range(0, 64)) AS i FROM be JOIN ve USING (item_id)) GROUP BY 1, 2")
def _(spark, d):
    v = vectors(spark, d)
    modes = v.where("item_id < 10").select(F.col("item_id").cast("int").alias("cluster_id"), F.col("tokens").alias("mode"))
    labels = written(Numeric().full_search(v, modes, None), "labels")
    return centroids.means(v, labels).select("cluster_id", F.posexplode("mode").alias("pos", "x")).withColumn("x", F.round("x", 6) + F.lit(0.0))


def mean_sql(passes: int, k: int = 10) -> str:
    """CTEs of exhaustive mean clustering: la_0 .. la_T; clusters without items keep their centre."""
    best = lambda m, old: f"SELECT item_id, cluster_id, d FROM (SELECT v.item_id, cluster_id, {'l.old' if old else 'NULL'} AS old, list_sum(list_transform(range(1, 65), lambda i: (v.v[i] - q[i]) * (v.v[i] - q[i]))) AS d FROM ve v {f'JOIN (SELECT item_id, cluster_id AS old FROM {old}) l USING (item_id)' if old else ''}, {m}) QUALIFY row_number() OVER (PARTITION BY item_id ORDER BY d, (cluster_id IS DISTINCT FROM old)::INT, cluster_id) = 1"
    order = md5_sql("'1:' || item_id", 15)
    parts = ["ve AS MATERIALIZED (SELECT vec_id AS item_id, embedding::DOUBLE[64] AS v FROM embeddings)", f"mo_0 AS MATERIALIZED (SELECT (row_number() OVER (ORDER BY {order}, item_id) - 1)::INTEGER AS cluster_id, v AS q FROM ve QUALIFY cluster_id < {k})", f"la_0 AS MATERIALIZED ({best('mo_0', None)})"]
    for t in range(1, passes + 1):
        new = f"SELECT cluster_id, list(x ORDER BY i) AS q FROM (SELECT cluster_id, i, avg(v[i]) AS x FROM (SELECT cluster_id, v, unnest(range(1, 65)) AS i FROM la_{t - 1} JOIN ve USING (item_id)) GROUP BY 1, 2) GROUP BY 1"
        parts.append(f"mo_{t} AS MATERIALIZED ({new} UNION ALL SELECT cluster_id, q FROM mo_{t - 1} WHERE cluster_id NOT IN (SELECT cluster_id FROM la_{t - 1}))")
        parts.append(f"la_{t} AS MATERIALIZED ({best(f'mo_{t}', f'la_{t - 1}')})")
    return "WITH " + ",\n".join(parts)


@R("mean_clustering", f"{mean_sql(5)} SELECT item_id, cluster_id, round(d, 6) AS distance FROM la_5")
def _(spark, d):
    return ExhaustiveClustering(10, max_iter=5, problem=Numeric()).fit(vectors(spark, d)).labels.withColumn("distance", F.round("distance", 6))


@R("mean_library", f"{mean_sql(5)} SELECT true AS cost_fits FROM (SELECT sum(d) FROM la_5)")
def _(spark, d):
    """The mean loop beside the library's: its cost lies within a tenth of the other's."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    v = vectors(spark, d)
    ours = ExhaustiveClustering(10, max_iter=20, problem=Numeric()).fit(v).labels.agg(F.sum("distance").alias("c")).first().c
    theirs = KMeans(k=10, seed=1, maxIter=20).fit(v.select(array_to_vector("tokens").alias("features"))).summary.trainingCost
    return spark.range(1).select((F.lit(ours) <= 1.1 * F.lit(theirs)).alias("cost_fits"))


@R("numeric_shortlist")
def _(spark, d):
    return ShortlistClustering(10, bands=8, rows=6, max_iter=5, problem=Numeric()).fit(vectors(spark, d)).labels


def mixed_items(spark: SparkSession, d: str) -> DataFrame:
    p = table(spark, d, "part")
    cats = F.array(F.concat(F.lit("brand="), "p_brand"), F.concat(F.lit("name="), "p_name"))
    nums = F.array(F.col("p_size") / 50.0, F.col("p_retailprice") / 2000.0)
    return p.select(F.col("p_partkey").alias("item_id"), F.struct(cats.alias("cats"), nums.alias("nums")).alias("tokens"), F.col("p_type").alias("truth"))


@R(
    "mixed_assign",
    """WITH it AS (SELECT p_partkey AS item_id, p_brand AS b, p_name AS n, p_size / 50.0 AS s, p_retailprice / 2000.0 AS p FROM part), d AS (SELECT i.item_id, (m.item_id)::INTEGER AS cluster_id, (i.b <> m.b)::INT + (i.n <> m.n)::INT + (pow(i.s - m.s, 2) + pow(i.p - m.p, 2)) AS distance FROM it i, it m WHERE m.item_id <= 25)
SELECT item_id, cluster_id, round(distance, 6) AS distance FROM d QUALIFY row_number() OVER (PARTITION BY item_id ORDER BY distance, cluster_id) = 1""",
)
def _(spark, d):
    items = mixed_items(spark, d)
    modes = items.where("item_id <= 25").select(F.col("item_id").cast("int").alias("cluster_id"), F.col("tokens").alias("mode"))
    return Mixed().full_search(items, modes, None).withColumn("distance", F.round("distance", 6))


@R("mixed_shortlist")
def _(spark, d):
    return ShortlistClustering(25, bands=8, rows=2, max_iter=3, problem=Mixed()).fit(mixed_items(spark, d)).labels


@R(
    "presence_assign",
    f"""WITH {BASKET_SQL}, q AS (SELECT item_id::INTEGER AS cluster_id, tokens AS mode FROM ba WHERE item_id % 50 = 1) SELECT item_id, cluster_id, distance FROM (SELECT item_id, cluster_id, (len(tokens) + len(mode) - 2 * len(list_intersect(tokens, mode)))::INTEGER AS distance FROM ba, q)
QUALIFY row_number() OVER (PARTITION BY item_id ORDER BY distance, cluster_id) = 1""",
)
def _(spark, d):
    items = written(baskets(spark, d).select("item_id", "tokens"), "items")
    modes = items.where("item_id % 50 = 1").select(F.col("item_id").cast("int").alias("cluster_id"), F.col("tokens").alias("mode"))
    return Presence().full_search(items, modes, None)


NEAR_SQL = r"""WITH s AS MATERIALIZED (SELECT doc_id, CASE WHEN len(w) >= 5 THEN list_sort(list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')))) ELSE [array_to_string(w, ' ')] END AS t FROM (SELECT doc_id, """ + WORDS + r""" AS w FROM documents) WHERE len(w) > 0),
m AS MATERIALIZED (SELECT doc_id, min(doc_id) OVER (PARTITION BY t) AS representative, t FROM s), e AS (SELECT doc_id, unnest(t) AS x, len(t) AS n FROM m WHERE doc_id = representative),
c AS (SELECT a.doc_id AS left_id, b.doc_id AS right_id, a.n AS na, b.n AS nb, count(*) AS c FROM e a JOIN e b ON a.x = b.x AND a.doc_id < b.doc_id GROUP BY 1, 2, 3, 4)
"""


def near_items(spark: SparkSession, d: str) -> DataFrame:
    """item_id, representative (the smallest id with the same set), tokens: five-word shingles, short texts as one."""
    words = textprep.words(F.col("text"))
    tokens = F.when(F.size(words) >= 5, F.sort_array(textprep.shingles(F.col("text"), 5))).otherwise(F.array(F.array_join(words, " ")))
    docs = table(spark, d, "documents").where(F.size(words) > 0).select(F.col("doc_id").alias("item_id"), tokens.alias("tokens"))
    digest = F.sha2(F.array_join("tokens", "\n"), 256)
    keyed = written(docs.withColumn("set", digest), "shingles")
    first = keyed.groupBy("set").agg(F.min("item_id").alias("representative"))  # by digest, so no texts move
    return keyed.join(first, "set").select("item_id", "representative", "tokens")


@R("near_copies", NEAR_SQL + "SELECT left_id, right_id, round(c / (na + nb - c), 6) AS jaccard FROM c WHERE 10 * c >= 8 * (na + nb - c)")
def _(spark, d):
    """Near copies between representatives of equal documents, from Jaccard 0.8: candidates of 32 bands of 5 rows, confirmed on the sets."""
    one = written(near_items(spark, d).where("item_id = representative").select("item_id", "tokens"), "representatives")
    pairs = index.candidate_pairs(index.band_rows(one, H.AffineFamily(160), 32, 5))
    coded = written(one.select("item_id", F.transform("tokens", lambda t: F.xxhash64(t)).alias("codes"), "tokens"), "coded")
    a, b = coded.select(F.col("item_id").alias("left_id"), F.col("codes").alias("l")), coded.select(F.col("item_id").alias("right_id"), F.col("codes").alias("r"))
    j = H.jaccard(F.col("l"), F.col("r"))
    return pairs.join(a, "left_id").join(b, "right_id").where(j >= 0.8).select("left_id", "right_id", F.round(j, 6).alias("jaccard"))


@R("near_copy_members", NEAR_SQL + "SELECT doc_id AS item_id, representative FROM m")
def _(spark, d):
    return near_items(spark, d).select("item_id", "representative")


@R("benchmark_leak", f"""WITH b AS (SELECT item_id, unnest(list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')))) AS s FROM (SELECT item_id, {WORDS} AS w FROM benchmark)), d AS (SELECT doc_id, unnest(list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')))) AS s FROM (SELECT doc_id, {WORDS} AS w FROM documents))
SELECT doc_id, item_id, count(*) AS shared FROM d JOIN b USING (s) GROUP BY 1, 2 HAVING count(*) >= 8""")
def _(spark, d):
    """Documents that share eight or more five-word runs with a benchmark passage."""
    b = table(spark, d, "benchmark").select("item_id", F.explode(textprep.shingles(F.col("text"), 5)).alias("s"))
    docs = table(spark, d, "documents").select("doc_id", F.explode(textprep.shingles(F.col("text"), 5)).alias("s"))
    return docs.join(b, "s").groupBy("doc_id", "item_id").agg(F.count(F.lit(1)).alias("shared")).where("shared >= 8")


@R("page_words", r"SELECT page_id, list_sort(list_distinct(regexp_extract_all(lower(regexp_replace(regexp_replace(html, '<(script|style)[^>]*>.*?</(script|style)>', ' ', 'gs'), '<[^>]*>', ' ', 'g')), '\p{L}+'))) AS tokens FROM pages")
def _(spark, d):
    plain = F.regexp_replace(F.regexp_replace("html", r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " "), "<[^>]*>", " ")
    return table(spark, d, "pages").select("page_id", F.sort_array(F.array_distinct(textprep.words(plain))).alias("tokens"))


@R("turn_words", f"SELECT conv_id, turn, role, list_sort(list_distinct({WORDS})) AS tokens FROM conversations")
def _(spark, d):
    return table(spark, d, "conversations").select("conv_id", "turn", "role", F.sort_array(F.array_distinct(textprep.words(F.col("text")))).alias("tokens"))


@R("quality_purity", "SELECT round(sum(m) / sum(s), 6) AS purity, count(*) AS clusters FROM (SELECT c, max(n) AS m, sum(n) AS s FROM (SELECT lang || '/' || source AS c, quality, count(*) AS n FROM documents JOIN labels USING (doc_id) GROUP BY 1, 2) GROUP BY 1)")
def _(spark, d):
    """Purity of the topics against the quality labels."""
    docs = table(spark, d, "documents").select(F.col("doc_id").alias("item_id"), F.concat("lang", F.lit("/"), "source").alias("cluster_id"))
    truth = table(spark, d, "labels").select(F.col("doc_id").alias("item_id"), F.col("quality").alias("truth"))
    return metrics.purity(docs, truth).withColumn("purity", F.round("purity", 6))


for number in (1, 2, 3, 4, 5, 6):

    @R(f"workload_{number}")
    def _(spark, d, number=number):
        """Passes of the baseline and the shortlist settings on planted items, with purity."""
        return workloads.planted_comparison(spark, d, number)


@R("workload_scaling")
def _(spark, d):
    return workloads.scaling(spark, d)


@R("growth_rates")
def _(spark, d):
    """Powers by which the compared values grow with items, clusters and attributes: 2, 1 and 1 for the baseline, lower for shortlists."""
    return workloads.growth(workloads.scaling(spark, d))


@R("workload_text_07")
def _(spark, d):
    """Topic vocabulary at 0.7; the same seeds for both methods."""
    return workloads.compare(spark, presence(spark, d, 0.7, "topic"), 80, ((20, 5), (1, 1)), problem=Presence())


@R("workload_text_03")
def _(spark, d):
    """Document vocabulary at 0.3, at most ten passes, one band of one row."""
    return workloads.compare(spark, presence(spark, d, 0.3, "document"), 80, ((1, 1),), problem=Presence(), max_iter=10)


def clustered(items: DataFrame, k: int) -> DataFrame:
    """Purity of shortlist clusters of set items against their truth, beside the largest class's share, which any clustering reaches."""
    items = written(items.select("item_id", "tokens", "truth").where("truth is not null"), "items")
    labels = ShortlistClustering(k, bands=20, rows=1, max_iter=3, problem=Presence()).fit(items).labels
    largest = items.groupBy("truth").agg(F.count(F.lit(1)).alias("n")).agg((F.max("n") / F.sum("n")).alias("largest_class"), F.sum("n").alias("items"))
    return metrics.purity(labels, items).crossJoin(largest).select("items", "clusters", "purity", "largest_class")


@R("purity_baskets")
def _(spark, d):
    """What customers buy, against their market segment."""
    return clustered(baskets(spark, d), 40)


@R("purity_pages")
def _(spark, d):
    """Words of pages, against their host."""
    p = table(spark, d, "pages")
    plain = F.regexp_replace(F.regexp_replace("html", r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " "), "<[^>]*>", " ")
    return clustered(p.select(F.col("page_id").alias("item_id"), F.sort_array(F.array_distinct(textprep.words(plain))).alias("tokens"), F.parse_url("url", F.lit("HOST")).alias("truth")), 40)


@R("purity_turns")
def _(spark, d):
    """Words of turns, against the role."""
    c = table(spark, d, "conversations")
    return clustered(c.select(F.xxhash64("conv_id", "turn").alias("item_id"), F.sort_array(F.array_distinct(textprep.words(F.col("text")))).alias("tokens"), F.col("role").alias("truth")), 40)


for label in ("quality", "toxic"):

    @R(f"purity_{label}")
    def _(spark, d, label=label):
        """Topic words of documents, against a label."""
        truth = table(spark, d, "labels").select(F.col("doc_id").alias("item_id"), F.col(label).cast("string").alias("truth"))
        return clustered(presence(spark, d, 0.3, "topic").select("item_id", "tokens").join(truth, "item_id"), 40)


# sources and sinks

for fmt in ("parquet", "orc", "json", "csv"):

    @R(f"source_{fmt}", "SELECT c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment FROM customer")
    def _(spark, d, fmt=fmt):
        """Written in one format and read back."""
        rows = table(spark, d, "customer")
        path = tables.write_any(rows, fmt, scratch(spark, fmt), **({"header": "true"} if fmt == "csv" else {}))
        return tables.read_any(spark, fmt, path, "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string", **({"header": "true"} if fmt == "csv" else {}))


@R("source_text", "SELECT r_name AS value FROM region")
def _(spark, d):
    path = tables.write_any(table(spark, d, "region").select("r_name"), "text", scratch(spark, "text"))
    return spark.read.text(path)


@R("source_binary_file", "SELECT r_name AS value FROM region")
def _(spark, d):
    path = scratch(spark, "binary")
    table(spark, d, "region").select("r_name").coalesce(1).write.text(path)
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path)
    return files.select(F.explode(F.split(F.rtrim(F.col("content").cast("string"), F.lit("\n")), "\n")).alias("value"))


@R("source_views", "SELECT count(*) AS n FROM nation JOIN region ON r_regionkey = n_regionkey")
def _(spark, d):
    tables.register_views(spark, d)
    return spark.sql("SELECT count(*) AS n FROM nation JOIN region ON r_regionkey = n_regionkey")


@R("source_planted")
def _(spark, d):
    """A planted item for each customer: the source makes the blocks of ids that have customers."""
    planted_source.register(spark)
    ids = table(spark, d, "customer").select(F.col("c_custkey").alias("item_id")).distinct()
    blocks = sorted(r.b for r in ids.select(F.floor(F.col("item_id") / planted_source.BLOCK).alias("b")).distinct().collect())  # a number for 10,000 customers
    made = spark.read.format("planted").option("m", "10").option("blocks", ",".join(map(str, blocks))).load()
    return made.join(ids, "item_id", "left_semi")


@R("source_bucketed_index", f"WITH {PART_ITEMS}, {signature_sql(B * ROWS)}, {bands_sql(ROWS)} SELECT band, count(*) AS n FROM br GROUP BY 1")
def _(spark, d):
    """Band rows as a bucketed table: grouping by bucket needs no shuffle then."""
    rows = tables.co_located(bucketed(part_items(spark, d)), "bucket", "band-rows")
    return rows.groupBy("band").agg(F.count(F.lit(1)).alias("n"))


@R("model_save_load", f"{clustering_sql(1, K, B, ROWS)} SELECT item_id, cluster_id, distance FROM label_1")
def _(spark, d):
    path = scratch(spark, "model")
    ShortlistClustering(K, bands=B, rows=ROWS, max_iter=1).fit(part_items(spark, d)).save(path)
    return ClusterModel.load(spark, path).labels


@R("model_transform")
def _(spark, d):
    items = part_items(spark, d)
    new = F.col("item_id") % 10 == 3
    return ShortlistClustering(K, bands=B, rows=ROWS, max_iter=2).fit(items.where(~new)).transform(items.where(new))


@R("model_summary", f"{clustering_sql(1, K, B, ROWS)} SELECT m.cluster_id, coalesce(l.size, 0) AS size, round(l.md, 6) AS mean_distance FROM (SELECT DISTINCT cluster_id FROM mode_0) m LEFT JOIN (SELECT cluster_id, count(*) AS size, avg(distance) AS md FROM label_1 GROUP BY 1) l USING (cluster_id)")
def _(spark, d):
    return ShortlistClustering(K, bands=B, rows=ROWS, max_iter=1).fit(part_items(spark, d)).summary().withColumn("mean_distance", F.round("mean_distance", 6))


# Python functions and the SQL surface


@R("udf_signature", f"WITH {PART_ITEMS}, {signature_sql(8)} SELECT item_id, list(v ORDER BY i) AS signature FROM sig GROUP BY 1")
def _(spark, d):
    return part_items(spark, d).select("item_id", udfs.signature_udf(8)(F.col("tokens")).alias("signature"))


@R("udf_nearest_mode", f"{clustering_sql(0, K)} SELECT item_id, cluster_id FROM label_0")
def _(spark, d):
    items = part_items(spark, d)
    return items.select("item_id", udfs.nearest_mode_udf(spark, centroids.seed_random(items, K))(F.col("tokens")).alias("cluster_id"))


@R("udaf_purity", f"{clustering_sql(0, K)} SELECT round(sum(m) / sum(s), 6) AS purity FROM (SELECT cluster_id, max(n) AS m, sum(n) AS s FROM (SELECT cluster_id, truth, count(*) AS n FROM label_0 JOIN it USING (item_id) GROUP BY 1, 2) GROUP BY 1)")
def _(spark, d):
    items, _, labels = seeded(spark, d)
    return labels.join(items.select("item_id", "truth"), "item_id").agg(F.round(udfs.purity_agg("cluster_id", "truth"), 6).alias("purity"))


@R("udtf_band_rows", f"WITH {PART_ITEMS}, {signature_sql(10)}, {bands_sql(2)} SELECT item_id, band, bucket FROM br")
def _(spark, d):
    udfs.register(spark)
    part_items(spark, d).createOrReplaceTempView("part_items")
    return spark.sql("SELECT item_id, b.band, b.bucket FROM part_items, LATERAL band_rows(tokens, 5, 2) b")


@R("sql_functions", "SELECT round(1 - pow(1 - pow(0.5, 5), 20), 6) AS pair, round(pow(pow(1 - 1.0 / 199, 25), 20), 6) AS bound")
def _(spark, d):
    udfs.register(spark)
    return spark.sql("SELECT round(pair_prob(0.5D, 20, 5), 6) AS pair, round(miss_bound(100, 25, 1, 20), 6) AS bound")


@R("map_in_pandas_distance", "SELECT vec_id AS item_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 5) AS distance FROM embeddings")
def _(spark, d):
    return udfs.block_distances(vectors(spark, d), [0.0] * 64).withColumn("distance", F.round("distance", 5))


@R("vector_functions", "SELECT a.vec_id, round(list_sum(list_transform(range(1, 65), lambda i: a.embedding[i]::DOUBLE * b.embedding[i])), 5) AS dot, round(sqrt(list_sum(list_transform(a.embedding, lambda x: x::DOUBLE * x))), 5) AS norm FROM embeddings a, (SELECT embedding FROM embeddings WHERE vec_id = 0) b")
def _(spark, d):
    v = vectors(spark, d)
    one = F.broadcast(v.where("item_id = 0").select(F.col("tokens").alias("q")))
    return v.crossJoin(one).select(F.col("item_id").alias("vec_id"), F.round(D.dot(F.col("tokens"), F.col("q")), 5).alias("dot"), F.round(D.norm(F.col("tokens")), 5).alias("norm"))


@R("vector_cosine", "SELECT a.vec_id, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 5) AS cosine FROM embeddings a, (SELECT embedding FROM embeddings WHERE vec_id = 1) b")
def _(spark, d):
    v = vectors(spark, d)
    one = F.broadcast(v.where("item_id = 1").select(F.col("tokens").alias("q")))
    return v.crossJoin(one).select(F.col("item_id").alias("vec_id"), F.round(D.cosine(F.col("tokens"), F.col("q")), 5).alias("cosine"))


@R("user_day_clusters")
def _(spark, d):
    """User-days as sets of event types and hours, clustered by shortlists."""
    e = table(spark, d, "events").select(F.xxhash64("user_id", F.col("ts").cast("date")).alias("item_id"), F.explode(F.array("event_type", F.concat(F.lit("h"), F.hour("ts").cast("string")))).alias("token"))
    return ShortlistClustering(20, bands=10, rows=2, max_iter=3, problem=Presence()).fit(I.set_items(e, "item_id", "token")).labels


@R("co_group_labels", "SELECT o_custkey % 50 AS k, count(*) AS n FROM orders GROUP BY 1")
def _(spark, d):
    """Cogrouped Python over two tables by one bounded key."""
    import pandas as pd

    o = table(spark, d, "orders").select((F.col("o_custkey") % 50).alias("k"), "o_orderkey")
    c = table(spark, d, "customer").select((F.col("c_custkey") % 50).alias("k"), "c_custkey")

    def count(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"k": left.k.head(1), "n": [len(left)] * min(len(left), 1)})

    return o.groupBy("k").cogroup(c.groupBy("k")).applyInPandas(count, "k long, n long")
