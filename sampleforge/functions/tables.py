"""Tables written once, so that the plans that read them stay small and nothing is computed twice."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_local: list[str] = []
_written: list[tuple[SparkSession, str]] = []


def shared_root(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names; without one a fresh local folder in local mode only, as in tests. Elsewhere
    executors could not see what others wrote, so it is an error."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    master = spark.sparkContext.master
    if master != "local" and not master.startswith("local["):
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    if not _local:
        _local.append(tempfile.mkdtemp(prefix="sampleforge-"))
        atexit.register(shutil.rmtree, _local[0], True)
    return _local[0]


def _delete(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def release(*tables: DataFrame) -> None:
    """Deletes settled tables that no plan reads any more."""
    for t in tables:
        if path := getattr(t, "_settled", None):
            _delete(t.sparkSession, path)
            _written[:] = [x for x in _written if x[1] != path]


def _release_all() -> None:
    for spark, path in _written:
        try:
            _delete(spark, path)
        except Exception:  # noqa: BLE001 - the session is gone; the folder belongs to the cluster
            return


atexit.register(_release_all)


def settle(df: DataFrame) -> DataFrame:
    """df, written under shared_root and read again; what is settled already stays as it is.

    For tables that later steps read several times: unlike persist, this also cuts the logical plan and survives lost
    executors. Tables stay until `release` or the end of the driver.
    """
    if getattr(df, "_settled", None) or getattr(df, "_held", None) is not None:
        return df
    spark = df.sparkSession
    path = f"{shared_root(spark)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _written.append((spark, path))
    out = spark.read.schema(df.schema).parquet(path)
    out._settled = path
    return out


def held(spark: SparkSession, table, schema) -> DataFrame:
    """A small Arrow table as a DataFrame that remembers it, so that later steps need no job to read it again."""
    out = spark.createDataFrame(table, schema)
    out._held = table
    return out


def settle_small(df: DataFrame, rows: int = 20_000, text_bytes: int = 8 << 20) -> DataFrame:
    """settle; a table that turns out to have at most `rows` rows and `text_bytes` bytes of Arrow data comes to the driver as well."""
    if getattr(df, "_held", None) is not None:
        return df
    out = settle(df)
    table = out.limit(rows + 1).toArrow()
    if table.num_rows > rows or table.nbytes > text_bytes:
        return out
    return held(df.sparkSession, table, out.schema)
