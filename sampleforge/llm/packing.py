"""Conflict-constrained best-fit packing.

Documents are cut into pieces of at most ``capacity`` tokens and dealt to shards of bounded size by a hash. In a shard, pieces go
largest first; open bins stand in order of residual capacity, and the successor search walks up from the piece's size until the
tightest compatible bin is found. Each bin carries two bitmaps: duplicate clusters it holds (no second document of a cluster may
enter) and sources that have filled their share of it (``source_percent`` of the capacity).

A token is a word here unless ``tokens`` names a column with counts. Every token of every document is packed exactly once.

Edge cases: null and empty texts have no tokens and get one piece of length 0 in the first compatible bin; null sources share one
source; null ids are packed like others; repeated rows are copies of one cluster; an empty table gives an empty result.
"""

from __future__ import annotations

from bisect import bisect_left, insort
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.llm.common import Scratch, lowered, small, through


@dataclass(frozen=True)
class Packing:
    capacity: int = 4096
    source_percent: int = 50
    shard_pieces: int = 20_000  # expected pieces of a shard


class Bins:
    """Open bins of one shard, ordered by residual; ties by age."""

    def __init__(self, capacity: int, source_percent: int):
        self.capacity, self.share = capacity, max(1, capacity * source_percent // 100)
        self.order: list[tuple[int, int]] = []  # (residual, bin)
        self.residual: list[int] = []
        self.clusters: list[int] = []  # bitmaps, by bin
        self.full_sources: list[int] = []
        self.amounts: list[dict[int, int]] = []

    def place(self, length: int, source: int, cluster: int) -> tuple[int, int]:
        """(bin, offset) for a piece; source and cluster are bit numbers."""
        taken, barred = 1 << cluster, 1 << source
        i = bisect_left(self.order, (length, -1))
        while i < len(self.order):
            b = self.order[i][1]
            if not self.clusters[b] & taken and not self.full_sources[b] & barred:
                del self.order[i]
                return b, self._put(b, length, source, taken, barred)
            i += 1
        b = len(self.residual)
        self.residual.append(self.capacity)
        self.clusters.append(0)
        self.full_sources.append(0)
        self.amounts.append({})
        return b, self._put(b, length, source, taken, barred)

    def _put(self, b: int, length: int, source: int, taken: int, barred: int) -> int:
        offset = self.capacity - self.residual[b]
        self.residual[b] -= length
        self.clusters[b] |= taken
        amount = self.amounts[b][source] = self.amounts[b].get(source, 0) + length
        if amount >= self.share:
            self.full_sources[b] |= barred
        if self.residual[b] > 0:
            insort(self.order, (self.residual[b], b))
        return offset


def pack_shard(pieces: pd.DataFrame, how: Packing) -> pd.DataFrame:
    """bin and bin_offset for pieces(n, source, cluster, ...), largest first."""
    pieces = pieces.sort_values(["n", "name", "start"], ascending=[False, True, True], kind="stable")
    repeated = pieces["cluster"].map(pieces["cluster"].value_counts()) > 1
    sources = pd.factorize(pieces["source"].fillna(""))[0]
    clusters = np.zeros(len(pieces), np.int64)  # bit 0 stands for clusters that nothing else of the shard belongs to
    clusters[repeated] = pd.factorize(pieces["cluster"][repeated])[0] + 1
    bins, out = Bins(how.capacity, how.source_percent), []
    for n, s, c in zip(pieces["n"].tolist(), sources.tolist(), clusters.tolist(), strict=True):
        out.append(bins.place(n, s, c))
        if c == 0:
            bins.clusters[out[-1][0]] &= ~1
    pieces = pieces.assign(bin=[b for b, _ in out], bin_offset=[o for _, o in out])
    return pieces


def pack(docs: DataFrame, how: Packing = Packing(), tokens: str | None = None, source: str = "source") -> DataFrame:  # noqa: B008
    """(doc_id, piece, start, length, shard, bin, bin_offset) for every piece of docs(doc_id, text, source)."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "packing")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col(source).cast("string").alias("source"), (F.col(tokens) if tokens else F.lit(None)).cast("long").alias("tokens"))

    def measure(batches):
        for batch in small(batches):
            given = batch.column(3).to_pylist()
            n = [g if g is not None else len(lowered(t).split()) for g, t in zip(given, batch.column(1).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), batch.column(4), pa.array(n, pa.int64())], ["doc_id", "source", "cluster", "n_tokens"])

    named = rows.withColumn("cluster", F.xxhash64(F.coalesce("text", F.lit(""))))
    sized = scratch.write(through(named, measure, "doc_id long, source string, cluster long, n_tokens long"), "sizes")
    cap = how.capacity
    cuts = F.sequence(F.lit(0), F.greatest(F.lit(0), F.expr(f"(n_tokens - 1) div {cap}")))
    pieces = sized.select("doc_id", "source", "cluster", "n_tokens", F.explode(cuts).alias("piece"))
    pieces = pieces.select("doc_id", "source", "cluster", "piece", (F.col("piece") * cap).alias("start"), F.least(F.lit(cap), F.col("n_tokens") - F.col("piece") * cap).alias("n"), F.xxhash64("doc_id", "cluster").alias("name"))
    total = sized.agg(F.sum(F.greatest(F.lit(1), F.ceil(F.col("n_tokens") / cap)))).first()[0] or 0
    shards = max(1, -(-total // how.shard_pieces))
    # Pieces and copies are spread by a hash of their place, so no id, cluster or source can fill a shard.
    dealt = pieces.withColumn("shard", F.pmod(F.xxhash64("name", "piece", F.lit(7)), F.lit(shards)))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        out = pack_shard(pdf, how)
        return pd.DataFrame({"doc_id": out["doc_id"], "piece": out["piece"], "start": out["start"], "length": out["n"], "shard": out["shard"], "bin": out["bin"], "bin_offset": out["bin_offset"]})

    return dealt.groupBy("shard").applyInPandas(run, "doc_id long, piece long, start long, length long, shard long, bin long, bin_offset long")
