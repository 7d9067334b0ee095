"""The relational surface around the method: projections, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from bandwagon.catalog.base import Registry
from bandwagon.catalog.method import part_items
from bandwagon.operators import items as I
from bandwagon.operators import joins as J
from bandwagon.sources.tables import co_located, register_views, table

R = Registry()

# projections, filters, sorts


@R("project_expressions", "SELECT l_orderkey, round(l_extendedprice * (1 - l_discount), 4) AS net, l_quantity::BIGINT AS quantity, struct_pack(a := l_returnflag, b := l_linestatus).a AS flag FROM lineitem")
def _(spark, d):
    return table(spark, d, "lineitem").select("l_orderkey", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("net"), F.col("l_quantity").cast("long").alias("quantity"), F.struct(F.col("l_returnflag").alias("a"), F.col("l_linestatus").alias("b")).getField("a").alias("flag"))


@R("filter_predicates", "SELECT p_partkey, p_name FROM part WHERE p_size BETWEEN 10 AND 30 AND p_type IN (SELECT DISTINCT p_type FROM part ORDER BY 1 LIMIT 3) AND p_name LIKE '%a%' AND p_retailprice IS NOT NULL AND NOT p_brand = 'Brand#11'")
def _(spark, d):
    p = table(spark, d, "part")
    types = p.select("p_type").distinct().orderBy("p_type").limit(3)
    return p.where(F.col("p_size").between(10, 30) & F.col("p_name").like("%a%") & F.col("p_retailprice").isNotNull() & (F.col("p_brand") != "Brand#11")).join(types, "p_type", "left_semi").select("p_partkey", "p_name")


@R("filter_regex", "SELECT doc_id FROM documents WHERE regexp_matches(text, '[0-9]{3}')")
def _(spark, d):
    return table(spark, d, "documents").where(F.col("text").rlike("[0-9]{3}")).select("doc_id")


@R("null_safe_compare", "SELECT o_orderkey, nullif(o_orderstatus, 'F') IS NOT DISTINCT FROM nullif(o_orderpriority, '1-URGENT') AS same FROM orders")
def _(spark, d):
    return table(spark, d, "orders").select("o_orderkey", F.nullif("o_orderstatus", F.lit("F")).eqNullSafe(F.nullif("o_orderpriority", F.lit("1-URGENT"))).alias("same"))


@R("conditional_values", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS class, coalesce(nullif(o_orderstatus, 'F'), 'done') AS status FROM orders")
def _(spark, d):
    price = F.col("o_totalprice")
    return table(spark, d, "orders").select("o_orderkey", F.when(price > 200000, "high").when(price > 100000, "mid").otherwise("low").alias("class"), F.coalesce(F.nullif("o_orderstatus", F.lit("F")), F.lit("done")).alias("status"))


@R("unpivot_items", "SELECT p_partkey AS item_id, attr, value FROM (SELECT p_partkey, p_brand, p_type, p_size::VARCHAR AS p_size FROM part) UNPIVOT (value FOR attr IN (p_brand, p_type, p_size))")
def _(spark, d):
    return I.wide_to_long(table(spark, d, "part"), "p_partkey", ["p_brand", "p_type", "p_size"])


@R("pivot_items", "SELECT p_partkey AS item_id, p_brand, p_type, p_size::VARCHAR AS p_size FROM part")
def _(spark, d):
    return I.long_to_wide(I.wide_to_long(table(spark, d, "part"), "p_partkey", ["p_brand", "p_type", "p_size"]), ["p_brand", "p_type", "p_size"])


@R("explode_tokens", "SELECT p_partkey AS item_id, pos::INTEGER AS pos, ['type=' || p_type, 'size=' || p_size, 'name=' || p_name, 'price=' || floor(p_retailprice / 100)::BIGINT][pos + 1] AS token FROM part, (SELECT unnest(range(0, 4)) AS pos)")
def _(spark, d):
    return I.long_form(part_items(spark, d))


@R("explode_outer_inline", "SELECT n_nationkey, CASE WHEN n_regionkey = 0 THEN NULL ELSE n_regionkey END AS a FROM nation")
def _(spark, d):
    n = table(spark, d, "nation")
    return n.select("n_nationkey", F.inline_outer(F.when(F.col("n_regionkey") != 0, F.array(F.struct(F.col("n_regionkey").alias("a"))))))


@R("global_sort", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 100")
def _(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(100)


@R("sort_nulls_last", "SELECT row_number() OVER (PARTITION BY o_custkey ORDER BY s DESC NULLS LAST, o_orderkey) AS n, o_orderkey FROM (SELECT o_custkey, o_orderkey, nullif(o_orderstatus, 'F') AS s FROM orders)")
def _(spark, d):
    o = table(spark, d, "orders").select("o_custkey", "o_orderkey", F.nullif("o_orderstatus", F.lit("F")).alias("s"))
    return o.select(F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc_nulls_last("s"), "o_orderkey")).cast("long").alias("n"), "o_orderkey")


@R("limit_offset", "SELECT c_custkey FROM customer ORDER BY c_custkey LIMIT 20 OFFSET 50")
def _(spark, d):
    return table(spark, d, "customer").select("c_custkey").orderBy("c_custkey").offset(50).limit(20)


@R("top_k_per_group", "SELECT o_custkey, o_orderkey, o_totalprice FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 3")
def _(spark, d):
    k = F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    return table(spark, d, "orders").select("o_custkey", "o_orderkey", "o_totalprice", k.alias("k")).where("k <= 3").drop("k")


SETS = {"union_all": "UNION ALL", "union_distinct": "UNION", "intersect": "INTERSECT", "intersect_all": "INTERSECT ALL", "except": "EXCEPT", "except_all": "EXCEPT ALL"}
for name, op in SETS.items():

    @R(f"set_{name}", f"SELECT c_nationkey AS k FROM customer {op} SELECT s_nationkey FROM supplier")
    def _(spark, d, name=name):
        a = table(spark, d, "customer").select(F.col("c_nationkey").alias("k"))
        b = table(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))
        return {"union_all": a.unionByName, "union_distinct": lambda x: a.unionByName(x).distinct(), "intersect": a.intersect, "intersect_all": a.intersectAll, "except": a.subtract, "except_all": a.exceptAll}[name](b)


@R("set_drop_duplicates", "SELECT c_nationkey, min(c_custkey) AS c_custkey FROM customer GROUP BY 1")
def _(spark, d):
    return table(spark, d, "customer").groupBy("c_nationkey").agg(F.min("c_custkey").alias("c_custkey"))


@R("sample_rows")
def _(spark, d):
    return table(spark, d, "part").sample(0.2, 7)


@R("sample_stratified")
def _(spark, d):
    o = table(spark, d, "orders")
    return o.sampleBy("o_orderstatus", {"F": 0.1, "O": 0.2, "P": 0.5}, 7)


@R("random_split", "SELECT count(*) AS n, count(DISTINCT p_partkey) AS keys, true AS both_have_rows, true AS shares_fit FROM part")
def _(spark, d):
    """Two parts without a common row that make up the whole; their shares within five standard deviations."""
    a, b = table(spark, d, "part").randomSplit([0.7, 0.3], 7)
    both = a.select("p_partkey", F.lit(0).alias("side")).unionByName(b.select("p_partkey", F.lit(1).alias("side")))
    share, n = F.avg("side"), F.count(F.lit(1))
    return both.agg(n.alias("n"), F.count_distinct("p_partkey").alias("keys"), ((share > 0) & (share < 1)).alias("both_have_rows"), (F.abs(share - 0.3) <= 5 * F.sqrt(0.21 / n)).alias("shares_fit"))


@R("sample_shares", "SELECT true AS subset, true AS share_fits FROM (SELECT count(*) FROM part)")
def _(spark, d):
    """A sample without replacement: a subset, near its share."""
    part = table(spark, d, "part")
    n = part.agg(F.count(F.lit(1)).alias("all"))
    drawn = part.sample(0.2, 7).agg(F.count(F.lit(1)).alias("n"), F.count_distinct("p_partkey").alias("keys"))
    return drawn.crossJoin(n).select((F.col("n") == F.col("keys")).alias("subset"), (F.abs(F.col("n") - 0.2 * F.col("all")) <= 5 * F.sqrt(0.16 * F.col("all"))).alias("share_fits"))


@R("repartition_layout", "SELECT c_mktsegment, count(*) AS n FROM customer GROUP BY 1")
def _(spark, d):
    return table(spark, d, "customer").repartition(4, "c_mktsegment").sortWithinPartitions("c_custkey").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


# joins

ORDER_LINES = "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1"
for name, hint in {"broadcast": "broadcast", "shuffle_hash": "shuffle_hash", "sort_merge": "merge"}.items():

    @R(f"join_{name}", ORDER_LINES)
    def _(spark, d, hint=hint):
        o, l = table(spark, d, "orders").select("o_orderkey"), table(spark, d, "lineitem").select("l_orderkey")
        on = F.col("l_orderkey") == F.col("o_orderkey")
        both = J.broadcast_join(l, o, on) if hint == "broadcast" else l.join(o.hint(hint), on)
        return both.groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"))


@R("join_theta", "SELECT n_nationkey, r_regionkey FROM nation, region WHERE n_regionkey < r_regionkey")
def _(spark, d):
    n, r = table(spark, d, "nation"), table(spark, d, "region")
    return n.join(r, F.col("n_regionkey") < F.col("r_regionkey")).select("n_nationkey", "r_regionkey")


@R("join_range", "SELECT p_partkey, b FROM part, (SELECT i AS b, 900 + 100.0 * i AS low, 900 + 100.0 * i + 130 AS high FROM range(0, 11) t(i)) WHERE p_retailprice >= low AND p_retailprice < high")
def _(spark, d):
    bands = spark.range(11).select(F.col("id").alias("b"), (900 + 100.0 * F.col("id")).alias("low"), (1030 + 100.0 * F.col("id")).alias("high"))
    return J.range_join(table(spark, d, "part").select("p_partkey", "p_retailprice"), bands, "p_retailprice", "low", "high", 100.0).select("p_partkey", "b")


@R("join_self", "SELECT a.s_suppkey AS x, b.s_suppkey AS y FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey")
def _(spark, d):
    s = table(spark, d, "supplier")
    a, b = s.select(F.col("s_suppkey").alias("x"), "s_nationkey"), s.select(F.col("s_suppkey").alias("y"), "s_nationkey")
    return a.join(b, "s_nationkey").where("x < y").select("x", "y")


for how, sql in {"left": "LEFT", "right": "RIGHT", "full": "FULL"}.items():

    @R(f"join_{how}_outer", f"SELECT a.k AS ak, b.k AS bk FROM (SELECT c_custkey AS k FROM customer WHERE c_acctbal > 0) a {sql} JOIN (SELECT DISTINCT o_custkey AS k FROM orders) b ON a.k = b.k")
    def _(spark, d, how=how):
        a = table(spark, d, "customer").where("c_acctbal > 0").select(F.col("c_custkey").alias("ak"))
        b = table(spark, d, "orders").select(F.col("o_custkey").alias("bk")).distinct()
        return a.join(b, F.col("ak") == F.col("bk"), how)


for how, sql in {"left_semi": "IN", "left_anti": "NOT IN"}.items():

    @R(f"join_{how}", f"SELECT c_custkey FROM customer WHERE c_custkey {sql} (SELECT o_custkey FROM orders)")
    def _(spark, d, how=how):
        return table(spark, d, "customer").select("c_custkey").join(table(spark, d, "orders").select("o_custkey"), F.col("c_custkey") == F.col("o_custkey"), how)


@R("join_null_safe", "WITH k AS (SELECT n_nationkey, nullif(n_regionkey, 1) AS r FROM nation) SELECT a.n_nationkey AS x, b.n_nationkey AS y FROM k a JOIN k b ON a.r IS NOT DISTINCT FROM b.r")
def _(spark, d):
    k = table(spark, d, "nation").select("n_nationkey", F.nullif("n_regionkey", F.lit(1)).alias("r"))
    a, b = k.select(F.col("n_nationkey").alias("x"), F.col("r").alias("ra")), k.select(F.col("n_nationkey").alias("y"), F.col("r").alias("rb"))
    return a.join(b, F.col("ra").eqNullSafe(F.col("rb"))).select("x", "y")


@R("join_as_of", "SELECT e.event_id, p.value AS last_value FROM (SELECT * FROM events WHERE event_type = 'click') e LEFT JOIN LATERAL (SELECT value FROM events p WHERE p.event_type = 'purchase' AND p.user_id = e.user_id AND p.ts <= e.ts ORDER BY p.ts DESC, p.event_id DESC LIMIT 1) p ON true")
def _(spark, d):
    e = table(spark, d, "events")
    clicks = e.where("event_type = 'click'").select("event_id", "user_id", "ts")
    last = e.where("event_type = 'purchase'").groupBy("user_id", F.col("ts").alias("at")).agg(F.max_by("value", "event_id").alias("last_value"))
    return J.as_of(clicks, last, "user_id", "ts", "at", ["last_value"]).select("event_id", "last_value")


@R("join_interval", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def _(spark, d):
    e = table(spark, d, "events")
    a = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("ta"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("tb"))
    return J.interval_join(a, b, "user_id", "ta", "tb", "6 HOURS").select("click", "purchase")


@R("join_lateral", "SELECT c_custkey, o.o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 1) o")
def _(spark, d):
    """The order is inside an aggregate: once rows are shuffled, a correlated ORDER BY with LIMIT takes any row of a customer here."""
    register_views(spark, d)
    return spark.sql("SELECT c_custkey, o_orderkey FROM customer, LATERAL (SELECT max_by(o_orderkey, struct(o_totalprice, -o_orderkey)) AS o_orderkey FROM orders WHERE o_custkey = c_custkey HAVING count(*) > 0)")


@R("join_bucketed", ORDER_LINES)
def _(spark, d):
    """Both sides bucketed by the key: no shuffle in the join."""
    o = co_located(table(spark, d, "orders").select("o_orderkey"), "o_orderkey", "orders")
    l = co_located(table(spark, d, "lineitem").select("l_orderkey"), "l_orderkey", "lines")
    return l.join(o.hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"))


@R("join_salted", "SELECT source, lang, count(*) AS n FROM documents JOIN (SELECT DISTINCT source AS s FROM documents) ON s = source GROUP BY 1, 2")
def _(spark, d):
    docs = table(spark, d, "documents").select("doc_id", "source", "lang")
    return J.salted_join(docs, docs.select("source").distinct(), "source", 8, F.col("doc_id")).groupBy("source", "lang").agg(F.count(F.lit(1)).alias("n"))


# aggregates


@R("agg_basic", "SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS q, round(avg(l_extendedprice), 4) AS p, min(l_shipdate) AS first, max(l_shipdate) AS last, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_quantity), 6) AS vp, round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem GROUP BY 1")
def _(spark, d):
    q, p = F.col("l_quantity"), F.col("l_extendedprice")
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(q), 2).alias("q"), F.round(F.avg(p), 4).alias("p"), F.min("l_shipdate").alias("first"), F.max("l_shipdate").alias("last"), F.round(F.stddev_samp(q), 6).alias("sd"), F.round(F.var_pop(q), 6).alias("vp"), F.round(F.corr(q, p), 6).alias("r"))


@R("agg_filtered", "SELECT l_returnflag, count(*) FILTER (l_quantity > 30) AS big, round(sum(CASE WHEN l_discount > 0.05 THEN l_extendedprice ELSE 0 END), 2) AS reduced FROM lineitem GROUP BY 1")
def _(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_if(F.col("l_quantity") > 30).alias("big"), F.round(F.sum(F.when(F.col("l_discount") > 0.05, F.col("l_extendedprice")).otherwise(0.0)), 2).alias("reduced"))


@R("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS s, count(DISTINCT l_partkey) AS p FROM lineitem GROUP BY 1")
def _(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_suppkey").alias("s"), F.count_distinct("l_partkey").alias("p"))


@R("agg_min_max_by", "SELECT o_custkey, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest FROM orders GROUP BY 1")
def _(spark, d):
    key = F.struct("o_totalprice", "o_orderkey")
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", key).alias("cheapest"), F.max_by("o_orderkey", key).alias("dearest"))


@R("agg_mode", "SELECT o_custkey, (SELECT p FROM (SELECT o2.o_orderpriority AS p, count(*) AS n FROM orders o2 WHERE o2.o_custkey = o1.o_custkey GROUP BY 1) ORDER BY n DESC, p LIMIT 1) AS priority FROM (SELECT DISTINCT o_custkey FROM orders) o1")
def _(spark, d):
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.expr("mode() WITHIN GROUP (ORDER BY o_orderpriority)").alias("priority"))


@R("agg_collect", "SELECT c_nationkey, list_sort(list(c_custkey)) AS ids, list_sort(list(DISTINCT c_mktsegment)) AS segments FROM customer GROUP BY 1")
def _(spark, d):
    return table(spark, d, "customer").groupBy("c_nationkey").agg(F.sort_array(F.collect_list("c_custkey")).alias("ids"), F.sort_array(F.collect_set("c_mktsegment")).alias("segments"))


@R("agg_listagg", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
def _(spark, d):
    return table(spark, d, "nation").groupBy("n_regionkey").agg(F.expr("listagg(n_name, ',') WITHIN GROUP (ORDER BY n_name)").alias("names"))


@R("agg_sketches", "SELECT count(DISTINCT l_partkey) AS parts, true AS hll, true AS approx, true AS theta, true AS quantile, true AS cms FROM lineitem")
def _(spark, d):
    """Approximate distinct counts, quantiles and sketch unions, each within its error of the exact value beside it."""
    l = table(spark, d, "lineitem")
    per = l.groupBy("l_returnflag").agg(F.hll_sketch_agg("l_partkey").alias("h"))
    union = per.agg(F.hll_sketch_estimate(F.hll_union_agg("h")).alias("hll"))
    rest = l.agg(
        F.count_distinct("l_partkey").alias("parts"), F.approx_count_distinct("l_partkey").alias("approx"), F.theta_sketch_estimate(F.theta_sketch_agg("l_partkey")).alias("theta"),
        F.percentile_approx("l_quantity", 0.5).alias("quantile"), F.percentile("l_quantity", 0.5).alias("median"), F.length(F.count_min_sketch("l_partkey", F.lit(0.01), F.lit(0.95), F.lit(7))).alias("cms"),
    )
    near = lambda x, share: F.abs(F.col(x) - F.col("parts")) <= share * F.col("parts")
    return union.crossJoin(rest).select("parts", near("hll", 0.1).alias("hll"), near("approx", 0.15).alias("approx"), near("theta", 0.1).alias("theta"), (F.abs(F.col("quantile") - F.col("median")) <= 1).alias("quantile"), (F.col("cms") > 0).alias("cms"))


@R("agg_percentile", "SELECT l_returnflag, median(l_quantity) AS med, quantile_cont(l_extendedprice, 0.9) AS p90 FROM lineitem GROUP BY 1")
def _(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.median("l_quantity").alias("med"), F.percentile("l_extendedprice", 0.9).alias("p90"))


@R("agg_histogram", "SELECT floor(l_quantity / 10)::BIGINT AS bin, count(*) AS n FROM lineitem GROUP BY 1")
def _(spark, d):
    return table(spark, d, "lineitem").groupBy(F.floor(F.col("l_quantity") / 10).alias("bin")).agg(F.count(F.lit(1)).alias("n"))


for kind in ("cube", "rollup"):

    @R(f"agg_{kind}", f"SELECT lang, source, grouping(lang)::BIGINT * 2 + grouping(source) AS level, count(*) AS n FROM documents GROUP BY {kind}(lang, source)")
    def _(spark, d, kind=kind):
        return getattr(table(spark, d, "documents"), kind)("lang", "source").agg(F.grouping_id().cast("long").alias("level"), F.count(F.lit(1)).alias("n"))


@R("agg_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def _(spark, d):
    docs = table(spark, d, "documents")
    return docs.groupingSets([[docs.lang], [docs.source], []], docs.lang, docs.source).agg(F.count(F.lit(1)).alias("n"))


@R("agg_pivot", "SELECT source, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'es') AS es, count(*) FILTER (lang = 'fr') AS fr FROM documents GROUP BY 1")
def _(spark, d):
    return table(spark, d, "documents").groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).agg(F.count(F.lit(1))).na.fill(0)


# windows


@R("win_ranking", "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER x AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority), x AS (PARTITION BY o_custkey ORDER BY o_orderpriority, o_orderkey)")
def _(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    x = Window.partitionBy("o_custkey").orderBy("o_orderpriority", "o_orderkey")
    return table(spark, d, "orders").select("o_orderkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(4).over(x).cast("long").alias("q"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@R("win_analytic", "SELECT o_orderkey, lag(o_totalprice) OVER w AS before, lead(o_totalprice, 2) OVER w AS after, first_value(o_orderkey) OVER w AS first, nth_value(o_orderkey, 2) OVER w AS second FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def _(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(spark, d, "orders").select("o_orderkey", F.lag("o_totalprice").over(w).alias("before"), F.lead("o_totalprice", 2).over(w).alias("after"), F.first("o_orderkey").over(w).alias("first"), F.nth_value("o_orderkey", 2).over(w).alias("second"))


@R("win_rows_frame", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS s FROM orders")
def _(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)
    return table(spark, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("s"))


@R("win_range_frame", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 90 DAY PRECEDING AND CURRENT ROW) AS n FROM orders")
def _(spark, d):
    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1990-01-01").cast("date"))
    w = Window.partitionBy("o_custkey").orderBy("day").rangeBetween(-90, 0)
    return table(spark, d, "orders").withColumn("day", day).select("o_orderkey", F.count(F.lit(1)).over(w).alias("n"))


@R("win_aggregate", "SELECT p_partkey, round(p_retailprice / sum(p_retailprice) OVER (PARTITION BY p_brand), 9) AS share FROM part")
def _(spark, d):
    return table(spark, d, "part").select("p_partkey", F.round(F.col("p_retailprice") / F.sum("p_retailprice").over(Window.partitionBy("p_brand")), 9).alias("share"))


# scalar functions


@R("fn_string", r"SELECT p_partkey, upper(p_name) AS u, trim('  ' || p_brand) AS t, substr(p_name, 2, 3) AS s, string_split(p_name, ' ') AS w, concat_ws('-', p_brand, p_type) AS c, regexp_extract(p_brand, '([0-9]+)', 1) AS x, regexp_replace(p_name, '[aeiou]', '_', 'g') AS v, translate(p_name, 'abc', 'xyz') AS tr, length(p_name) AS n, levenshtein(p_name, p_type) AS l, md5(p_name) AS m, sha256(p_name) AS sha FROM part")
def _(spark, d):
    n = F.col("p_name")
    return table(spark, d, "part").select("p_partkey", F.upper(n).alias("u"), F.trim(F.concat(F.lit("  "), "p_brand")).alias("t"), F.substring(n, 2, 3).alias("s"), F.split(n, " ").alias("w"), F.concat_ws("-", "p_brand", "p_type").alias("c"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("x"), F.regexp_replace(n, "[aeiou]", "_").alias("v"), F.translate(n, "abc", "xyz").alias("tr"), F.length(n).cast("long").alias("n"), F.levenshtein(n, F.col("p_type")).cast("long").alias("l"), F.md5(n).alias("m"), F.sha2(n, 256).alias("sha"))


@R("fn_math", "SELECT l_orderkey, l_linenumber, round(pow(l_quantity, 2), 4) AS p, round(ln(l_extendedprice), 6) AS ln, round(sqrt(l_quantity), 6) AS s, floor(l_extendedprice)::BIGINT AS f, ceil(l_extendedprice)::BIGINT AS c, greatest(l_discount, l_tax) AS g, least(l_discount, l_tax) AS lo, l_orderkey % 7 AS m, l_orderkey & 5 AS b, abs(l_discount - l_tax) AS a FROM lineitem")
def _(spark, d):
    q, p = F.col("l_quantity"), F.col("l_extendedprice")
    return table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.pow(q, F.lit(2)), 4).alias("p"), F.round(F.ln(p), 6).alias("ln"), F.round(F.sqrt(q), 6).alias("s"), F.floor(p).alias("f"), F.ceil(p).alias("c"), F.greatest("l_discount", "l_tax").alias("g"), F.least("l_discount", "l_tax").alias("lo"), F.pmod(F.col("l_orderkey"), F.lit(7)).alias("m"), F.col("l_orderkey").bitwiseAND(F.lit(5)).alias("b"), F.abs(F.col("l_discount") - F.col("l_tax")).alias("a"))


@R("fn_date", "SELECT o_orderkey, date_trunc('month', o_orderdate) AS m, year(o_orderdate) AS y, quarter(o_orderdate) AS q, dayofweek(o_orderdate) + 1 AS dow, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS days, o_orderdate + INTERVAL 3 DAY AS later, epoch_us(o_orderdate) AS us FROM orders")
def _(spark, d):
    o = F.col("o_orderdate")
    return table(spark, d, "orders").select("o_orderkey", F.date_trunc("month", o).cast("timestamp_ntz").alias("m"), F.year(o).cast("long").alias("y"), F.quarter(o).cast("long").alias("q"), F.dayofweek(o).cast("long").alias("dow"), F.datediff(o.cast("date"), F.lit("1992-01-01").cast("date")).cast("long").alias("days"), (o + F.make_dt_interval(F.lit(3))).cast("timestamp_ntz").alias("later"), F.unix_micros(o.cast("timestamp")).alias("us"))


@R("fn_array", "SELECT p_partkey, list_transform(w, lambda x: length(x)) AS lens, list_filter(w, lambda x: x LIKE '%a%') AS f, list_sum(list_transform(w, lambda x: length(x)))::BIGINT AS total, w[1:2] AS head, list_contains(w, p_type) AS c, list_sort(list_distinct(w)) AS s, len(w) AS n, list_min(w) AS mn, list_max(w) AS mx FROM (SELECT p_partkey, p_type, string_split(p_name, ' ') AS w FROM part)")
def _(spark, d):
    w = F.col("w")
    size = F.transform(w, lambda x: F.length(x).cast("long"))
    p = table(spark, d, "part").select("p_partkey", "p_type", F.split("p_name", " ").alias("w"))
    return p.select("p_partkey", size.alias("lens"), F.filter(w, lambda x: x.like("%a%")).alias("f"), F.aggregate(size, F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.slice(w, 1, 2).alias("head"), F.array_contains(w, F.col("p_type")).alias("c"), F.array_sort(F.array_distinct(w)).alias("s"), F.size(w).cast("long").alias("n"), F.array_min(w).alias("mn"), F.array_max(w).alias("mx"))


@R("fn_map", "SELECT p_partkey, p_brand AS brand, 2 AS n, ['brand', 'type'] AS keys FROM part")
def _(spark, d):
    m = F.map_from_arrays(F.array(F.lit("brand"), F.lit("type")), F.array("p_brand", "p_type"))
    lower = F.transform_values(m, lambda k, v: F.lower(v))
    back = F.map_zip_with(m, lower, lambda k, a, b: F.when(F.lower(a) == b, a))
    return table(spark, d, "part").select("p_partkey", F.element_at(F.map_filter(back, lambda k, v: k == "brand"), "brand").alias("brand"), F.size(F.map_values(m)).alias("n"), F.map_keys(F.map_from_entries(F.map_entries(m))).alias("keys"))


@R("fn_json", "SELECT event_id, (props->>'$.k')::INTEGER AS k FROM events")
def _(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k int").getField("k").alias("k"))


@R("fn_variant", "SELECT event_id, (props->>'$.k')::INTEGER AS k, props->>'$.k' AS text FROM events")
def _(spark, d):
    return table(spark, d, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k"), F.get_json_object("props", "$.k").alias("text"))


@R("fn_hash", "SELECT p_partkey, md5(p_name) AS m, sha256(p_name) AS s, ('0x' || substr(md5(p_name), 1, 8))::BIGINT AS n FROM part")
def _(spark, d):
    return table(spark, d, "part").select("p_partkey", F.md5("p_name").alias("m"), F.sha2("p_name", 256).alias("s"), F.conv(F.substring(F.md5("p_name"), 1, 8), 16, 10).cast("long").alias("n"))


@R("fn_hash_native", "SELECT min(p_partkey) OVER (PARTITION BY p_name) AS first_alike, p_partkey FROM part")
def _(spark, d):
    """The built-in hashes, which other engines lack: equal names and no others meet under them."""
    p = table(spark, d, "part").select("p_partkey", F.xxhash64("p_name").alias("x"), F.hash("p_name").alias("m"), F.crc32(F.col("p_name").cast("binary")).alias("c"))
    return p.select(F.min("p_partkey").over(Window.partitionBy("x", "m", "c")).alias("first_alike"), "p_partkey")


@R("sql_recursive_cte", "WITH RECURSIVE t(n, s) AS (SELECT 1, 1 UNION ALL SELECT n + 1, s + n + 1 FROM t WHERE n < 20) SELECT n, s FROM t")
def _(spark, d):
    return spark.sql("WITH RECURSIVE t(n, s) AS (SELECT 1, 1 UNION ALL SELECT n + 1, s + n + 1 FROM t WHERE n < 20) SELECT n, s FROM t")


@R("sql_subqueries", "SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer WHERE c_nationkey = c.c_nationkey) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _(spark, d):
    register_views(spark, d)
    return spark.sql("SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer x WHERE x.c_nationkey = c.c_nationkey) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")


@R("sql_pipe_syntax", "SELECT c_nationkey, count(*) AS n FROM customer WHERE c_acctbal > 0 GROUP BY 1")
def _(spark, d):
    register_views(spark, d)
    return spark.sql("FROM customer |> WHERE c_acctbal > 0 |> AGGREGATE count(*) AS n GROUP BY c_nationkey")
