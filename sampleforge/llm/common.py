"""Helpers shared by the operators: word hashing, scratch tables, bounded broadcasts."""

from __future__ import annotations

import atexit
import re
import uuid

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sampleforge.functions.tables import shared_root

LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_MIX = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9))


def lowered(text: str | None) -> bytes:
    """UTF-8 bytes with A-Z lower-cased; null reads as empty."""
    return (text or "").encode("utf-8", "surrogatepass").translate(LOWER)


def word_hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))


def finish(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, so that every output bit depends on every input bit."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def shingle_hashes(hashes: np.ndarray, width: int) -> np.ndarray:
    """Hashes of the runs of `width` words, in order; fewer words make one shingle, none make none."""
    if not len(hashes):
        return hashes
    width = min(width, len(hashes))
    n = len(hashes) - width + 1
    out = np.full(n, width, np.uint64)
    for k in range(width):
        out = (out ^ hashes[k : k + n]) * _MIX[k % 3]
        out ^= out >> np.uint64(29)
    return finish(out)


def shingle_set(text: str | None, width: int) -> np.ndarray:
    return np.unique(shingle_hashes(word_hashes(lowered(text).split()), width))


def through(df: DataFrame, run, schema) -> DataFrame:
    """df.mapInArrow, with batches bounded for whole texts: the default of 10,000 rows holds tens of MB on either side of the
    pipe, many times that for long texts. Both settings may change at any time; values a user has lowered stay."""
    conf = df.sparkSession.conf
    for key, most in (("spark.sql.execution.arrow.maxRecordsPerBatch", 1000), ("spark.sql.execution.arrow.maxBytesPerBatch", 8 << 20)):
        now = re.match(r"-?\d+", str(conf.get(key, None) or ""))
        if not now or not 0 < int(now[0]) <= most:
            conf.set(key, str(most))
    return df.mapInArrow(run, schema)


def small(batches, rows: int = 1000):
    """Arrow batches in slices of a few rows, so that a task holds few texts as Python objects at a time."""
    for batch in batches:
        for k in range(0, batch.num_rows, rows):
            yield batch.slice(k, rows)


class Scratch:
    """Tables written once to the shared folder, so that no later step or lost executor repeats the work.

    Tables that the returned plan still reads stay until the driver's process ends; `drop` removes the others early. With
    `own_shuffles` the shuffle files of a table go as soon as it is written, not when the driver next collects garbage.
    """

    def __init__(self, spark: SparkSession, name: str, own_shuffles: bool = False):
        self.spark = spark
        self.own_shuffles = own_shuffles
        self.root = f"{shared_root(spark)}/{name}-{uuid.uuid4().hex[:12]}"
        self.count = 0
        atexit.register(self.drop)

    def write(self, df: DataFrame, name: str = "t") -> DataFrame:
        self.count += 1
        path = f"{self.root}/{self.count:03d}-{name}"
        conf, key = self.spark.conf, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
        before = conf.get(key, None)
        try:
            if self.own_shuffles:
                conf.set(key, "true")
            df.write.mode("overwrite").parquet(path)
        finally:
            if self.own_shuffles:
                conf.set(key, before) if before is not None else conf.unset(key)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._scratch_path = path
        return out

    def drop(self, *tables: DataFrame) -> None:
        paths = [t._scratch_path for t in tables] or [self.root]
        try:
            jvm = self.spark.sparkContext._jvm
            conf = self.spark.sparkContext._jsc.hadoopConfiguration()
            for p in paths:
                path = jvm.org.apache.hadoop.fs.Path(p)
                path.getFileSystem(conf).delete(path, True)
        except Exception:  # noqa: BLE001 - the session is gone at exit; the folder belongs to the cluster
            if tables:
                raise


def parts_of(df: DataFrame, least: int = 0) -> int:
    """How many partitions a range or hash deal should use: what the session asks for, at least `least`."""
    return max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), least)


def narrow_semi(df: DataFrame, ids: DataFrame, key: str, most: int) -> DataFrame:
    """Rows of df whose key is in ids: broadcast behind a count of ids, a shuffled semi join beyond it."""
    small = ids.limit(most + 1).count() <= most
    return df.join(F.broadcast(ids) if small else ids, key, "left_semi")
