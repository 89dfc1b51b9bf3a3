"""Document fingerprints from improbable byte windows.

Every 64-byte window is ranked by how far its entropy lies from what text usually has (windows of almost no entropy are the most
common of all and come last), ties by the window's hash. A window that is the best-ranked of at least 8 consecutive
neighbourhoods of 32 windows becomes a feature. Features, in text order, set five bits each in a chain of 2048-bit Bloom
filters, 160 features a filter. The likeness of two digests is the mean over the filters of the shorter of the best
overlap with a filter of the other, normalised so that 0 is what chance gives and 1 is full containment.

The rank is a fixed rule, not a corpus statistic, so fingerprints of different runs compare and equal texts have equal ones.

Texts under 256 bytes have too few windows to choose from: every 12-byte window is a feature there. Such a text and one of 256
bytes or more are compared on the 12-byte windows of both texts (`likeness_of`); their fingerprints alone do not compare.

Edge cases: null and empty texts have the empty fingerprint (likeness 1 to another empty one, 0 to others); texts under 12 bytes
have one feature, the whole text; null ids come last in the order; rows that repeat an id are ordered by text; a single
row is its own next document; an empty table gives an empty result.
"""

from __future__ import annotations

import base64
import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.llm.common import finish, parts_of, small, through

WINDOW, REACH, LEAST_RUN, BITS, HASHES, FILL = 64, 32, 8, 2048, 5, 160
SHORT, SHORT_WINDOW = 256, 12  # texts under so many bytes keep every window of so many
_SCALE = 1 << 16
_CLOGC = np.array([0] + [round(c * np.log2(c) * _SCALE) for c in range(1, WINDOW + 1)], np.int64)
_USUAL, _STEP, _LEVELS, _POOR = 3.9, 64, 255, 1.0  # bits of entropy: usual value, levels a bit, levels, below this a window is poor
_R = 0x9E3779B97F4A7C15


@dataclass
class _Powers:
    up: np.ndarray
    down: np.ndarray


_powers = _Powers(np.ones(1, np.uint64), np.ones(1, np.uint64))


def _powers_to(n: int) -> _Powers:
    if len(_powers.up) < n:
        size = 1 << n.bit_length()
        for name, r in (("up", _R), ("down", pow(_R, -1, 1 << 64))):
            x = np.full(size, r, np.uint64)
            x[0] = 1
            setattr(_powers, name, np.cumprod(x, dtype=np.uint64))
    return _powers


def _entropy_levels(b: np.ndarray) -> np.ndarray:
    """For each window, how usual its entropy is: 0 the most improbable, _LEVELS the most usual or poorest."""
    n = len(b)
    order = np.argsort(b, kind="stable")
    key = b[order].astype(np.int64) * (n + 2 * WINDOW) + order
    t = np.arange(n)
    came, gone = np.empty(n, np.int64), np.empty(n, np.int64)
    before = t - np.searchsorted(key, key - (WINDOW - 1), "left")
    after = np.searchsorted(key, key + (WINDOW - 1), "right") - t
    came[order] = _CLOGC[before + 1] - _CLOGC[before]
    gone[order] = _CLOGC[after] - _CLOGC[after - 1]
    first = int(_CLOGC[np.bincount(b[:WINDOW], minlength=256)].sum())
    total = np.empty(n - WINDOW + 1, np.int64)
    total[0] = first
    np.cumsum(came[WINDOW:] - gone[: n - WINDOW], out=total[1:])
    total[1:] += first
    entropy = 6 - total / (WINDOW * _SCALE)
    level = _LEVELS - np.minimum(np.abs(entropy - _USUAL) * _STEP, _LEVELS).astype(np.int64)
    level[entropy < _POOR] = _LEVELS
    return level


def features(data: bytes, every: bool = False) -> np.ndarray:
    """Feature hashes in text order; `every` takes all short windows of a text of any length."""
    n = len(data)
    if every or n < SHORT:
        width = min(SHORT_WINDOW, n)
        return np.array([xxhash.xxh3_64_intdigest(data[k : k + width]) for k in range(n - width + 1)] if n else [], np.uint64)
    b = np.frombuffer(data, np.uint8)
    p = _powers_to(n + 1)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(b * p.up[:n], out=sums[1:])
    hashes = finish((sums[WINDOW:] - sums[:-WINDOW]) * p.down[: n - WINDOW + 1])
    rank = (_entropy_levels(b).astype(np.uint64) << np.uint64(56)) | (hashes >> np.uint64(8))
    best, size, reach = rank, 1, min(REACH, len(rank))
    while size < reach:
        step = min(size, reach - size)
        best = np.minimum(best[:-step], best[step:])
        size += step
    starts = np.flatnonzero(np.append(True, best[1:] != best[:-1]))
    runs = np.diff(np.append(starts, len(best)))
    keep = starts[runs >= LEAST_RUN]
    return finish(best[keep] if len(keep) else best.min(keepdims=True))


def filters(found: np.ndarray) -> np.ndarray:
    """The chained filters as [filter, bit] of 0 and 1."""
    n = -(-len(found) // FILL)
    out = np.zeros((n, BITS), np.uint8)
    at = np.arange(len(found)) // FILL
    for k in range(HASHES):
        out[at, (found >> np.uint64(11 * k)).astype(np.int64) & (BITS - 1)] = 1
    return out


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    if len(a) == len(b) and np.array_equal(a, b):
        return 1.0
    if not len(a) or not len(b):
        return 0.0
    if len(a) > len(b) or len(a) == len(b) and a.sum() > b.sum():
        a, b = b, a
    na, nb = a.sum(axis=1, dtype=np.int64).astype(float), b.sum(axis=1, dtype=np.int64).astype(float)
    score = np.empty(len(a))
    fb = b.astype(np.float32)
    for i in range(0, len(a), 64):
        shared = a[i : i + 64].astype(np.float32) @ fb.T
        chance = na[i : i + 64, None] * nb / BITS
        most = np.minimum(na[i : i + 64, None], nb)
        score[i : i + 64] = ((shared - chance) / np.maximum(most - chance, 1e-9)).max(axis=1)
    return float(np.clip((score * na).sum() / na.sum(), 0, 1))


def likeness_of(one: bytes, two: bytes, a: np.ndarray, b: np.ndarray) -> float:
    """The likeness of two texts with filters a and b. Where one is short and one not, of the short windows of both, the longer
    text's a piece at a time."""
    if (len(one) < SHORT) == (len(two) < SHORT) or not one or not two:
        return likeness(a, b)
    one, two = sorted((one, two), key=len)
    a, step = filters(features(one, True)), 400 * FILL
    width = min(SHORT_WINDOW, len(one))
    na, best = a.sum(axis=1, dtype=np.int64).astype(float), np.full(len(a), -1.0)
    for k in range(0, len(two) - SHORT_WINDOW + 1, step):
        piece = two[k : k + step + SHORT_WINDOW - 1]
        found = features(piece, True) if width == SHORT_WINDOW else np.array([xxhash.xxh3_64_intdigest(piece[i : i + width]) for i in range(len(piece) - width + 1)], np.uint64)
        b = filters(found)
        chance, most = na[:, None] * b.sum(axis=1) / BITS, np.minimum(na[:, None], b.sum(axis=1))
        best = np.maximum(best, ((a.astype(np.float32) @ b.astype(np.float32).T - chance) / np.maximum(most - chance, 1e-9)).max(axis=1))
    return float(np.clip((best * na).sum() / na.sum(), 0, 1))


def written(f: np.ndarray) -> str:
    return base64.b64encode(np.packbits(f, axis=1).tobytes()).decode()


def fingerprint_text(text: str | None) -> str:
    return written(filters(features((text or "").encode("utf-8", "surrogatepass"))))


def read_fingerprint(text: str) -> np.ndarray:
    return np.unpackbits(np.frombuffer(base64.b64decode(text), np.uint8)).reshape(-1, BITS)


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint) for every row of docs(doc_id, text)."""

    def run(batches):
        for batch in small(batches):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([fingerprint_text(t) for t in batch.column(1).to_pylist()], pa.string())], ["doc_id", "fingerprint"])

    return through(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), run, "doc_id long, fingerprint string")


def edited(text: str, following: str) -> str:
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


_OUT = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def with_neighbours(docs: DataFrame, buckets_a_part: int = 3) -> DataFrame:
    """Each row's fingerprint, its edited text's, and their likenesses; the next document is that of the next smaller id.

    Rows are dealt once, to buckets of neighbouring ids; the first row of each bucket is also dealt to the bucket before
    it (of the first bucket to the last), so that no row needs another bucket's text.
    """
    spark = docs.sparkSession
    least = -(2**63)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    rows = rows.withColumn("at", F.coalesce("doc_id", F.lit(least)))
    parts = parts_of(docs)
    n = parts * buckets_a_part
    cuts = rows.agg(F.percentile_approx("at", [k / n for k in range(1, n)], 10 * n)).first()[0] or []
    cuts = sorted(set(cuts))
    bucket = F.size(F.filter(F.array(*map(F.lit, cuts)).cast("array<long>"), lambda x: x >= F.col("at"))) if cuts else F.lit(0)
    rows = rows.withColumn("bucket", bucket)
    firsts = sorted(tuple(r) for r in rows.groupBy("bucket").agg(F.max("at")).collect())  # one row a bucket
    guests = [(at, firsts[k - 1][0]) for k, (_, at) in enumerate(firsts)]
    homes = F.array(F.struct(F.col("bucket").alias("b"), F.lit(False).alias("guest")))
    both = F.when(F.col("before").isNotNull(), F.concat(homes, F.array(F.struct(F.col("before").alias("b"), F.lit(True).alias("guest"))))).otherwise(homes)
    dealt = rows.join(F.broadcast(spark.createDataFrame(guests, "at long, before int")), "at", "left").select("doc_id", "at", "text", F.explode(both).alias("x"))
    dealt = dealt.select("doc_id", "text", F.col("x.b").alias("bucket"), F.col("x.guest").alias("guest"), "at").repartition(parts, "bucket").sortWithinPartitions("bucket", "guest", F.desc("at"), "text")

    def run(batches):
        held, bucket = None, None  # the row that waits for the next: id, text, filters, bytes
        for batch in small(batches):
            out: list[list] = [[] for _ in range(7)]
            for doc, text, b, guest in zip(*(c.to_pylist() for c in batch.columns[:4]), strict=True):
                if b != bucket:
                    held, bucket = None, b
                elif held is None:
                    continue  # a second guest
                raw = text.encode("utf-8", "surrogatepass")
                own = filters(features(raw))
                if held is not None:
                    new = edited(held[1], text)
                    data = new.encode("utf-8", "surrogatepass")
                    changed = filters(features(data))
                    row = (held[0], len(held[1]), hashlib.sha256(data).hexdigest(), written(held[2]), written(changed), likeness_of(held[3], data, held[2], changed), likeness_of(held[3], raw, held[2], own))
                    for column, x in zip(out, row, strict=True):
                        column.append(x)
                held = None if guest else (doc, text, own, raw)
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()), strict=True)], [x.split()[0] for x in _OUT.split(", ")])

    return through(dealt.select("doc_id", "text", "bucket", "guest"), run, _OUT)
