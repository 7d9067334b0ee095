"""Reading and writing: given tables, other formats, bucketed tables, and lineage cuts in the shared folder."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; columns and filters applied to it reach the Parquet scan."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        table(spark, sf_dir, name).createOrReplaceTempView(name)


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, which all machines share.

    Only where driver and executors are one process may it be unset; then a temporary folder is made.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that all machines share")
        base = tempfile.mkdtemp(prefix="checkpoints-")
        atexit.register(shutil.rmtree, base, ignore_errors=True)
        spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


def scratch(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


_left: dict[str, SparkSession] = {}


def _delete(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(at, True)


def _delete_all() -> None:
    """At the end of the process; a session that has ended already leaves its files to the owner of the folder."""
    for path, spark in _left.items():
        try:
            _delete(spark, path)
        except Exception:  # noqa: BLE001, PERF203
            return


atexit.register(_delete_all)


def _kept(df: DataFrame, path: str, seen: Observation | None) -> DataFrame:
    _left[path] = df.sparkSession
    df._written_path = path
    df._observed = seen.get if seen else {}
    return df


def observed(df: DataFrame) -> dict:
    """What written or co_located have counted on the way."""
    return df._observed


def written(df: DataFrame, name: str, observe: dict[str, Column] | None = None, **options: str) -> DataFrame:
    """df as Parquet in the shared folder, read back: no lineage, known sizes, and safe from lost executors.

    observe: aggregates that are worked out while writing.  The files go with ``forget``, or else when the process ends.
    """
    path = scratch(df.sparkSession, name)
    seen = Observation() if observe else None
    source = df.observe(seen, *(c.alias(x) for x, c in observe.items())) if observe else df
    source.write.options(**options).parquet(path)
    return _kept(df.sparkSession.read.schema(df.schema).parquet(path), path, seen)


def forget(*frames: DataFrame | None) -> None:
    """Deletes the files of written frames that nothing reads any more."""
    for df in frames:
        path = getattr(df, "_written_path", None)
        if path in _left:
            _delete(_left.pop(path), path)


def co_located(df: DataFrame, by: str, name: str, buckets: int | None = None, observe: dict[str, Column] | None = None, **options: str) -> DataFrame:
    """df in the shared folder, bucketed by a column: joins and groups on it with frames of as many buckets move no row.

    Buckets follow spark.sql.shuffle.partitions.  The catalog entry goes at once; the frame keeps its buckets.
    """
    spark = df.sparkSession
    path = scratch(spark, name)
    entry = path.rsplit("/", 1)[1].replace("-", "_")
    n = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
    seen = Observation() if observe else None
    source = df.observe(seen, *(c.alias(x) for x, c in observe.items())) if observe else df
    source.write.bucketBy(n, by).sortBy(by).format("parquet").options(**options).option("path", path).saveAsTable(entry)
    out = spark.table(entry).select("*")
    out.schema  # noqa: B018  resolved before the entry goes
    spark.sql(f"DROP TABLE {entry}")
    out._lies_by = by
    return _kept(out, path, seen)


def lies_by(df: DataFrame, by: str) -> bool:
    """Whether df comes from co_located with this column as it is."""
    return getattr(df, "_lies_by", None) == by


def read_any(spark: SparkSession, fmt: str, path: str, schema: str | None = None, **options: str) -> DataFrame:
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write_any(df: DataFrame, fmt: str, path: str, **options: str) -> str:
    df.write.format(fmt).options(**options).mode("errorifexists").save(path)
    return path


def fits_broadcast(df: DataFrame, limit_bytes: int = 64 << 20) -> bool:
    """Whether the optimiser's size estimate of a written table is under the limit."""
    plan = df._jdf.queryExecution().optimizedPlan()
    return int(str(plan.stats().sizeInBytes())) <= limit_bytes
