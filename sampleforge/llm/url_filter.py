"""URL filter: a blocked Bloom filter in front of an exact hash join.

Entries are pairs of host and path start with a verdict. A url asks for every suffix of its host; the Bloom filter holds the hosts of
all entries, and the few suffixes it passes are joined with the lengths that the path starts of that host have. For each length the
url asks for host and path start, again past the filter, and only possible hits are joined exactly with the entries, which removes the
false positives. Of the entries that fit, the longest wins (ties: the smaller text). What a url asks for is bounded by its own
length, whatever the list holds, and no entry is left out.

Rules are matched with the url's host and path as they are; listed urls in canonical form on both sides: no user part, port or
final dot in the host, escapes of unreserved characters decoded (others in upper case), dot segments resolved.

The filter has 512-bit blocks, seven bits a key, about 16 bits a key but never more than ``most_blocks`` blocks (64 bytes each):
its size is bounded whatever the list holds, a longer list only passes more false positives to the exact join.

Edge cases: a null url, or one without ``://``, has empty host and path and fits nothing; repeated rows are all judged; an
empty list allows everything; an entry may have an empty path (the whole host); entries with a null host or path are skipped;
malformed escapes stay as they are.
"""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

_ASCII = ("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def host_of(url: str) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")), *_ASCII)


def path_of(url: str) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def _bits(h: Column, blocks: int) -> list[Column]:
    return [F.pmod(h, F.lit(blocks)).cast("int"), *[F.shiftrightunsigned(F.xxhash64(h), 9 * k).bitwiseAND(511).cast("int") for k in range(7)]]


def bloom(keys: DataFrame, most_blocks: int = 1 << 17) -> np.ndarray:
    """The filter of keys(key) as [block, word]; built in the cluster, at most `most_blocks` * 64 bytes come back."""
    n = keys.count()
    blocks = int(min(most_blocks, max(1, 1 << int(np.ceil(np.log2(max(1, n * 16 / 512)))))))
    block, *bits = _bits(F.xxhash64("key"), blocks)
    rows = keys.select(block.alias("block"), F.explode(F.array(*bits)).alias("bit"))
    words = rows.groupBy("block", F.expr("bit div 64").alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, bit % 64)")).alias("mask")).collect()
    out = np.zeros((blocks, 8), np.uint64)
    for r in words:
        out[r["block"], r["word"]] = np.uint64(r["mask"] & 0xFFFFFFFFFFFFFFFF)
    return out


def _passes(table: np.ndarray):
    blocks = len(table)

    @F.pandas_udf("array<boolean>")
    def test(block: pd.Series, bits: pd.Series) -> pd.Series:
        """Per key of a url: may it be listed?"""
        sizes = block.map(len).to_numpy()
        if not sizes.sum():
            return pd.Series([[] for _ in sizes])
        b = np.concatenate([np.asarray(x) for x in block])
        k = np.concatenate([np.asarray(x) for x in bits]).reshape(len(b), 7)
        word = table[b[:, None], k >> 6]
        hit = ((word >> (k & 63).astype(np.uint64)) & np.uint64(1)).all(axis=1) if blocks else np.zeros(len(b), bool)
        return pd.Series(np.split(hit, np.cumsum(sizes)[:-1]))

    return test


_UNRESERVED = frozenset(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-._~")
_ESCAPE = re.compile(r"%([0-9A-Fa-f]{2})")


def canonical_path(path: str) -> str:
    """Escapes of unreserved characters decoded, all others in upper case, dot segments resolved."""
    if "%" in path:
        path = _ESCAPE.sub(lambda m: chr(int(m[1], 16)) if int(m[1], 16) in _UNRESERVED else f"%{m[1].upper()}", path)
    if "/." not in path:
        return path
    out: list[str] = []
    parts = path.split("/")
    for i, part in enumerate(parts):
        if part in (".", ".."):
            if part == ".." and len(out) > 1:
                out.pop()
            if i == len(parts) - 1:
                out.append("")
        else:
            out.append(part)
    return "/".join(out)


def _canonical(path: str) -> Column:
    @F.pandas_udf(T.StringType())
    def canonical(paths: pd.Series) -> pd.Series:
        return paths.map(canonical_path, na_action="ignore")

    return canonical(F.col(path))


def canonical_host(host: str | Column) -> Column:
    """Without user part, port and final dot."""
    return F.regexp_replace(F.regexp_replace(F.regexp_replace(host, r"^.*@", ""), r":[0-9]*$", ""), r"\.$", "")


def _possible(table: np.ndarray, keys: Column) -> Column:
    """Those of an array of keys that the filter passes."""
    hashed = F.transform(keys, lambda k: F.xxhash64(k))
    block = F.transform(hashed, lambda h: _bits(h, len(table))[0])
    bits = F.flatten(F.transform(hashed, lambda h: F.array(*_bits(h, len(table))[1:])))
    return F.filter(F.zip_with(keys, _passes(table)(block, bits), lambda k, ok: F.when(ok, k)), lambda k: k.isNotNull())


def filter_urls(pages: DataFrame, rules: DataFrame, listed: DataFrame, most_blocks: int = 1 << 17, broadcast_rows: int = 200_000) -> DataFrame:
    """(page_id, host, path, rule, verdict): a rule's verdict where one fits, else block for listed urls and allow for others.

    rules(host, path, verdict) and listed(host, path), hosts in lower case, share one filter and one exact join; a rule beats
    any listing. The entries are broadcast up to `broadcast_rows`, else joined by shuffle.
    """
    ruled = rules.select(F.lit(2).alias("kind"), "host", "path", "verdict")
    both = ruled.unionByName(listed.select(F.lit(1).alias("kind"), canonical_host("host").alias("host"), _canonical("path").alias("path"), F.lit("block").alias("verdict")))
    both = both.where("host is not null and path is not null").select(F.concat(F.col("kind").cast("string"), "host").alias("at"), F.length("path").alias("n"), F.concat(F.col("kind").cast("string"), "host", "path").alias("key"), "kind", "verdict", F.concat("host", "path").alias("text"))
    entries = both.groupBy("key").agg(F.min("verdict").alias("verdict"), F.first("kind").alias("kind"), F.first("text").alias("text"))
    lengths = both.groupBy("at").agg(F.array_sort(F.collect_set("n")).alias("lengths"))  # a host has no more lengths than its longest entry
    table = bloom(both.select("key").union(both.select(F.concat("at", F.lit("\n")))).distinct(), most_blocks)
    few = entries.limit(broadcast_rows + 1).count() <= broadcast_rows
    near = F.broadcast if few else (lambda x: x)

    rows = pages.select("page_id", host_of("url").alias("host"), path_of("url").alias("path")).withColumn("row", F.monotonically_increasing_id())
    plain, clean = F.struct(F.lit("2").alias("k"), F.col("host").alias("h"), F.col("path").alias("p")), F.struct(F.lit("1").alias("k"), canonical_host("host").alias("h"), _canonical("path").alias("p"))
    named = rows.withColumn("form", F.explode(F.array(plain, clean))).select("row", "page_id", "host", "path", "form.*")
    parts = F.split("h", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.concat("k", F.array_join(F.slice(parts, i, F.size(parts)), "."), F.lit("\n")))
    named = named.withColumn("hosts", F.when(F.col("h") == "", F.array().cast("array<string>")).otherwise(suffixes))
    met = named.select("row", "p", F.explode(_possible(table, F.col("hosts"))).alias("at")).withColumn("at", F.expr("substring(at, 1, length(at) - 1)")).join(near(lengths), "at")
    starts = F.transform(F.filter("lengths", lambda n: n <= F.length("p")), lambda n: F.concat("at", F.expr("p").substr(F.lit(1), n)))
    asked = met.withColumn("keys", starts).select("row", F.explode(_possible(table, F.col("keys"))).alias("key"))
    order = F.struct(F.col("kind"), F.length("text").alias("n"), F.col("text"), F.col("verdict"))
    best = asked.join(near(entries), "key").groupBy("row").agg(F.max(order).alias("best"))
    out = rows.join(best, "row", "left")
    return out.select("page_id", "host", "path", F.when(F.col("best.kind") == 2, F.col("best.text")).alias("rule"), F.coalesce("best.verdict", F.lit("allow")).alias("verdict"))
