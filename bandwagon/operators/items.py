"""Items from tables: aligned categorical attributes, sets of present words, baskets.

``tokens`` of categorical items is an array aligned by attribute, NULL where the value is null: two nulls match
in the distance, and neither is hashed.  ``tokens`` of set items is a sorted array of distinct tokens.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class ItemSpec:
    """The id, the attributes (name -> column) in their fixed order, and the truth class if there is one."""

    item_id: Column
    attributes: dict[str, Column]
    truth: Column | None = None

    @property
    def width(self) -> int:
        return len(self.attributes)


def token(name: str, value: Column) -> Column:
    """attribute=value; NULL for a null value."""
    return F.when(value.isNotNull(), F.concat(F.lit(f"{name}="), value.cast("string")))


def categorical_items(df: DataFrame, spec: ItemSpec) -> DataFrame:
    """item_id, tokens, width and truth (a string, null without a truth class)."""
    truth = spec.truth.cast("string") if spec.truth is not None else F.lit(None).cast("string")
    return df.select(spec.item_id.cast("long").alias("item_id"), F.array(*(token(n, c) for n, c in spec.attributes.items())).alias("tokens"), F.lit(spec.width).alias("width"), truth.alias("truth"))


def binned(value: Column, low: float, high: float, bins: int) -> Column:
    """A numeric column as one of ``bins`` equal classes; outliers fall in 0 and bins + 1."""
    return F.width_bucket(value.cast("double"), F.lit(low), F.lit(high), F.lit(bins)).cast("int")


def coded(items: DataFrame) -> DataFrame:
    """Tokens as 64-bit codes: 8 bytes a token instead of a string in every later step."""
    return items.withColumn("tokens", F.transform("tokens", lambda t: F.when(t.isNotNull(), F.xxhash64(t))))


def code_collisions(items: DataFrame) -> DataFrame:
    """Codes that stand for several tokens (should be empty)."""
    flat = items.select(F.explode("tokens").alias("token")).where("token is not null").distinct()
    return flat.groupBy(F.xxhash64("token").alias("code")).agg(F.count(F.lit(1)).alias("n")).where("n > 1")


def long_form(items: DataFrame) -> DataFrame:
    """item_id, pos, token: one row an attribute."""
    return items.select("item_id", F.posexplode("tokens").alias("pos", "token"))


def wide_to_long(df: DataFrame, item_id: str, columns: list[str]) -> DataFrame:
    """(item_id, attr, value) rows of a wide table, nulls left out."""
    return df.select(F.col(item_id).alias("item_id"), *(F.col(c).cast("string").alias(c) for c in columns)).unpivot("item_id", columns, "attr", "value").where("value is not null")


def long_to_wide(long: DataFrame, columns: list[str]) -> DataFrame:
    return long.groupBy("item_id").pivot("attr", columns).agg(F.first("value"))


def set_items(rows: DataFrame, item_id: str, member: str, truth: str | None = None) -> DataFrame:
    """One set item for each id from rows of (id, member): baskets, words of documents."""
    keep = [F.first(truth).cast("string").alias("truth")] if truth else []
    return rows.groupBy(F.col(item_id).cast("long").alias("item_id")).agg(F.sort_array(F.collect_set(F.col(member).cast("string"))).alias("tokens"), *keep)


def star_rows(lineitem: DataFrame, orders: DataFrame, customer: DataFrame, nation: DataFrame, region: DataFrame, part: DataFrame, supplier: DataFrame) -> DataFrame:
    """Order lines joined with their dimensions; each join is on a key, so the planner may broadcast what is small."""
    sn = nation.select(F.col("n_nationkey").alias("s_nation_key"), F.col("n_name").alias("s_nation"))
    return (
        lineitem.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        .join(customer, F.col("o_custkey") == F.col("c_custkey"))
        .join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
        .join(region, F.col("n_regionkey") == F.col("r_regionkey"))
        .join(part, F.col("l_partkey") == F.col("p_partkey"))
        .join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
        .join(sn, F.col("s_nationkey") == F.col("s_nation_key"))
    )


#: Order lines have no key; these six columns together are unique.
LINE_KEY = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice")


def line_id() -> Column:
    """A 63-bit id from the six columns, for which no global order is needed."""
    return F.xxhash64(*LINE_KEY).bitwiseAND(F.lit((1 << 63) - 1))


#: Lines of one order at most, for numbers that any SQL engine can make.
LINES = 10_000


def line_number() -> Column:
    """order * LINES + the line's place in its order by the other five columns."""
    order = Window.partitionBy("l_orderkey").orderBy(*LINE_KEY[1:])
    return (F.col("l_orderkey") * LINES + F.row_number().over(order)).cast("long")


def star_spec(item_id: Column) -> ItemSpec:
    return ItemSpec(
        item_id,
        {
            "flag": F.col("l_returnflag"),
            "status": F.col("l_linestatus"),
            "quantity": F.floor(F.col("l_quantity") / 10),
            "discount": F.round(F.col("l_discount") * 100).cast("int"),
            "tax": F.round(F.col("l_tax") * 100).cast("int"),
            "year": F.year("l_shipdate"),
            "month": F.month("l_shipdate"),
            "orderstatus": F.col("o_orderstatus"),
            "priority": F.col("o_orderpriority"),
            "segment": F.col("c_mktsegment"),
            "brand": F.col("p_brand"),
            "type": F.col("p_type"),
            "size": F.floor(F.col("p_size") / 10),
            "suppliernation": F.col("s_nation"),
        },
        F.col("n_name"),
    )
