"""Near duplicates by a MinHash forest.

Every document gets a signature of ``trees * depth`` minima.  Each tree is one sorted order of a stretch of the signature; in
that order documents that share a long prefix are neighbours.  Work goes in three steps:

1. sort every tree (a range shuffle, ties by id, so that a hot region is spread over tasks), compare each document with the
   next in the order when they share at least ``base`` minima, and confirm on full shingle sets;
2. contract the confirmed links to components;
3. in each region (documents that share ``base`` minima of a tree) that still holds several components, compare across the
   components. Small regions list their pairs. Crowded ones are compared in blocks of bounded size, every document outside
   the region's largest component with all others, on full sets. A region above ``split`` documents is first split at
   greater depth, each part on its own, until it is smaller or the key ends; the links found so leave fewer components, and
   those are then compared across the whole region, whatever its size.

Equal word sequences are one node from the start, so copies never meet in pairs.  At similarity 0.85 a pair shares three
minima in none of 16 trees with probability (1 - 0.85**3)**16 = 2.5e-7; in step 3 a second filter on the signature passes a
pair of that similarity, where pairs are listed, with probability above 1 - 1e-6. Crowded regions have no such filter.

Edge cases: null text is empty; texts without words link with nothing and keep their own id; rows with a null id are kept
and unlinked (component null, kept true); rows that repeat an id count as one document with several texts; ties do not
matter, as links are symmetric; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.llm.common import Scratch, lowered, narrow_semi, parts_of, shingle_hashes, shingle_set, small, through, word_hashes
from sampleforge.llm.components import components


@dataclass(frozen=True)
class Forest:
    width: int = 5  # words in a shingle
    percent: int = 80  # links have 100 * intersection >= percent * union
    trees: int = 20
    depth: int = 6  # minima in a tree's key
    base: int = 3  # minima that neighbours must share
    crowd: int = 16  # documents of a region up to which pairs are listed
    split: int = 4096  # documents of a region above which it is split at greater depth
    block: int = 512  # documents of one side of a block
    seed: int = 20240229
    broadcast_ids: int = 1_000_000  # ids broadcast at most (8 bytes each)

    def factors(self) -> tuple[np.ndarray, np.ndarray]:
        rng = np.random.default_rng(self.seed)
        k = self.trees * self.depth
        return rng.integers(1, 2**63, k, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 2**63, k, dtype=np.uint64)

    def least_agreement(self) -> int:
        """Equal minima below which a pair of the wanted similarity is all but impossible (five deviations)."""
        k, p = self.trees * self.depth, self.percent / 100
        return max(0, int(k * p - 5 * (k * p * (1 - p)) ** 0.5))


def minima(shingles: np.ndarray, a: np.ndarray, b: np.ndarray) -> bytes:
    """The signature, as big-endian words, so that byte order is the order of the minima."""
    best = np.full(len(a), 0xFFFFFFFF, np.uint64)
    for start in range(0, len(shingles), 2048):
        x = shingles[None, start : start + 2048] * a[:, None]
        x += b[:, None]
        np.minimum(best, (x >> np.uint64(32)).min(axis=1), out=best)
    return best.astype(">u4").tobytes()


def sketch(docs: DataFrame, how: Forest) -> DataFrame:
    """(doc_id, hi, lo, n_shingles, sig) for every row; hi and lo name the word sequence, sig is null without words."""

    def run(batches):
        a, b = how.factors()
        for batch in small(batches):
            hi, lo, n, sig = [], [], [], []
            for text in batch.column(1).to_pylist():
                words = lowered(text).split()
                name = xxhash.xxh3_128_digest(b" ".join(words))
                own = np.unique(shingle_hashes(word_hashes(words), how.width))
                hi.append(int.from_bytes(name[:8], "big", signed=True))
                lo.append(int.from_bytes(name[8:], "big", signed=True))
                n.append(len(own))
                sig.append(minima(own, a, b) if len(own) else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(hi, pa.int64()), pa.array(lo, pa.int64()), pa.array(n, pa.int64()), pa.array(sig, pa.binary())], ["doc_id", "hi", "lo", "n_shingles", "sig"])

    return through(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), run, "doc_id long, hi long, lo long, n_shingles long, sig binary")


def _walk(base: int):
    """Over one sorted partition: pairs of neighbours, members of regions, and the rows at both ends."""

    names = ["kind", "tree", "key", "a", "b"]
    cut = base * 4

    def run(batches):
        from pyspark import TaskContext

        part, last, first_seen, last_was_member = TaskContext.get().partitionId(), None, False, False
        for batch in batches:
            rows: list[list] = [[], [], [], [], []]

            def add(*row, rows=rows):
                for column, x in zip(rows, row, strict=True):
                    column.append(x)

            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if not first_seen:
                    add(1, row[0], row[1], row[2], part)
                    first_seen = True
                near = last is not None and last[0] == row[0] and last[1][:cut] == row[1][:cut]
                if near:
                    if last[2] != row[2]:
                        add(0, None, None, min(last[2], row[2]), max(last[2], row[2]))
                    if not last_was_member:
                        add(3, *last, None)
                    add(3, *row, None)
                last, last_was_member = row, near
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, (pa.int32(), pa.int32(), pa.binary(), pa.int64(), pa.int64()), strict=True)], names)
        if last is not None:
            yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip((2, *last, part), (pa.int32(), pa.int32(), pa.binary(), pa.int64(), pa.int64()), strict=True)], names)

    return run


def _confirm(pairs: DataFrame, texts: DataFrame, how: Forest) -> DataFrame:
    """Those of pairs(a, b) whose full shingle sets are similar enough, as (u, v)."""

    def run(batches):
        held: tuple[str | None, np.ndarray] = (None, np.empty(0, np.uint64))
        for batch in small(batches, 500):
            u, v = [], []
            for a, b, ta, tb in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if held[0] != ta:
                    held = (ta, shingle_set(ta, how.width))
                one, two = held[1], shingle_set(tb, how.width)
                common = len(one) + len(two) - len(np.union1d(one, two))
                if common and 100 * common >= how.percent * (len(one) + len(two) - common):
                    u.append(a)
                    v.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], ["u", "v"])

    left = texts.select(F.col("node").alias("a"), F.col("text").alias("ta"))
    right = texts.select(F.col("node").alias("b"), F.col("text").alias("tb"))
    return through(pairs.join(right, "b").join(left, "a").select("a", "b", "ta", "tb"), run, "u long, v long")


def _texts(docs: DataFrame, pairs: DataFrame, how: Forest) -> DataFrame:
    ids = pairs.select(F.col("a").alias("node")).unionByName(pairs.select(F.col("b").alias("node"))).distinct()
    named = docs.select(F.col("doc_id").cast("long").alias("node"), F.col("text").cast("string"))
    return narrow_semi(named, ids, "node", how.broadcast_ids)


def _prefix(depth: int):
    return F.xxhash64("tree", F.substring("key", 1, 4 * depth))


def _regions(members: DataFrame, how: Forest, scratch: Scratch) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(region, n, node, comp) of regions that hold several components: those for pairs, those for blocks, and whole those that
    were split."""
    few, many, whole, rest = None, None, None, members
    for depth in range(how.base, how.depth + 1):
        at = rest.withColumn("region", _prefix(depth))
        placed = scratch.write(at.join(_mixed(at), "region"), "regions")
        most = 2**62 if depth == how.depth else how.split
        own = [placed.where(c).select("region", "n", "node", "comp") for c in (F.col("n") <= how.crowd, (F.col("n") > how.crowd) & (F.col("n") <= most))]
        few, many = own if few is None else [x.unionByName(y) for x, y in zip((few, many), own, strict=True)]
        rest = placed.where(F.col("n") > most).select("tree", "key", "node", "comp")
        if whole is None:
            whole = placed.where(F.col("n") > most).select("region", "node", "comp")
        if depth < how.depth and rest.isEmpty():
            break
    return few, many, whole


def _mixed(placed: DataFrame) -> DataFrame:
    """(region, n) of the regions of placed(region, comp) that hold several components."""
    return placed.groupBy("region").agg(F.count("*").alias("n"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("region", "n")


def _pairs(few: DataFrame) -> DataFrame:
    """Pairs (a, b) of different components within small regions."""
    one, two = (few.select("region", F.col("node").alias(x), F.col("comp").alias(f"c{x}")) for x in "ab")
    return one.join(two, "region").where("ca < cb").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def _blocks(many: DataFrame, docs: DataFrame, how: Forest) -> DataFrame:
    """Links (u, v) in crowded regions: documents outside the largest component against all, block by block, on full sets.

    A block compares at most about `block` documents with as many; common shingles are counted by one matrix product, and
    only links that tie components together leave it.
    """
    size = many.groupBy("region", "comp").agg(F.count("*").alias("m"), F.max("n").alias("n"))
    main = size.groupBy("region").agg(F.max(F.struct("m", "comp")).alias("top"), F.max("n").alias("n"))
    main = main.select("region", F.col("top.comp").alias("main"), F.ceil((F.col("n") - F.col("top.m")) / how.block).alias("qa"), F.ceil(F.col("n") / how.block).alias("qs"))
    placed = many.select("region", "node", "comp").join(main, "region").withColumn("h", F.xxhash64("node", F.lit(5)))
    stands = placed.select("region", "node", "comp", F.lit(False).alias("asks"), F.explode(F.expr("sequence(0, qa - 1)")).alias("x"), F.pmod("h", F.col("qs")).alias("y"))
    asks = placed.where("comp <> main").select("region", "node", "comp", F.lit(True).alias("asks"), F.pmod("h", F.col("qa")).alias("x"), F.explode(F.expr("sequence(0, qs - 1)")).alias("y"))
    rows = stands.unionByName(asks)
    ids = many.select("node").distinct()
    named = docs.select(F.col("doc_id").cast("long").alias("node"), F.col("text").cast("string"))
    texts = narrow_semi(named, ids, "node", how.broadcast_ids).groupBy("node").agg(F.first("text").alias("text"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["node", "asks"])
        sets: dict[int, np.ndarray] = {}
        for node, text in zip(pdf["node"].tolist(), pdf["text"].tolist(), strict=True):
            if node not in sets:
                sets[node] = shingle_set(text, how.width)
        names, asked = pdf["node"].to_numpy(), pdf["asks"].to_numpy()
        a, s = names[asked], names[~asked]
        if not len(a) or not len(s):
            return pd.DataFrame({"u": [], "v": []})
        vocabulary, count = np.unique(np.concatenate(list(sets.values())), return_counts=True)
        vocabulary = vocabulary[count > 1]  # what one document alone has is in no intersection
        inter = np.zeros((len(a), len(s)), np.float32)
        for k in range(0, len(vocabulary), 4096):
            part = vocabulary[k : k + 4096]
            left, right = (np.stack([np.isin(part, sets[x], assume_unique=True) for x in side]).astype(np.float32) for side in (a, s))
            inter += left @ right.T
        na, ns = (np.array([len(sets[x]) for x in side], np.float64) for side in (a, s))
        inter = inter.astype(np.float64)
        near = (inter > 0) & (100 * inter >= how.percent * (na[:, None] + ns[None, :] - inter))
        comp = dict(zip(names.tolist(), pdf["comp"].tolist(), strict=True))
        top: dict[int, int] = {}

        def root(c: int) -> int:
            while top.get(c, c) != c:
                c = top[c]
            return c

        out = []
        for i, j in np.argwhere(near).tolist():
            x, y = root(comp[int(a[i])]), root(comp[int(s[j])])
            if x != y:
                top[max(x, y)] = min(x, y)
                out.append((int(a[i]), int(s[j])))
        return pd.DataFrame(out, columns=["u", "v"])

    return rows.join(texts, "node").groupBy("region", "x", "y").applyInPandas(run, "u long, v long")


def _alike(pairs: DataFrame, nodes: DataFrame, how: Forest) -> DataFrame:
    """Pairs whose signatures agree often enough to be worth the full comparison."""
    least = how.least_agreement()

    def run(batches):
        for batch in batches:
            a, b, sa, sb = (c.to_pylist() for c in batch.columns)
            keep = [bool((np.frombuffer(x, ">u4") == np.frombuffer(y, ">u4")).sum() >= least) for x, y in zip(sa, sb, strict=True)]
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(mask), batch.column(1).filter(mask)], ["a", "b"])

    left, right = nodes.select(F.col("node").alias("a"), F.col("sig").alias("sa")), nodes.select(F.col("node").alias("b"), F.col("sig").alias("sb"))
    return through(pairs.join(left, "a").join(right, "b").select("a", "b", "sa", "sb"), run, "a long, b long").distinct()


def _tied(stars: DataFrame, found: DataFrame, scratch: Scratch) -> DataFrame:
    """Components after more links: one edge a node stands for all links before, so earlier links are not contracted again."""
    if found.isEmpty():
        return stars
    return components(stars.select(F.col("node").alias("u"), F.col("comp").alias("v")).unionByName(found), scratch)


def near_duplicates(docs: DataFrame, how: Forest = Forest()) -> DataFrame:  # noqa: B008 - frozen
    """(doc_id, n_shingles, component_id, kept) for every row of docs(doc_id, text); see the module's text."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "forest")
    rows = scratch.write(sketch(docs, how), "sketch")
    nodes = rows.where("sig is not null and doc_id is not null").groupBy("hi", "lo").agg(F.min("doc_id").alias("node"), F.first("sig").alias("sig"))
    nodes = scratch.write(nodes, "nodes")

    step = 4 * how.depth
    ordered = (
        nodes.select("node", F.explode(F.expr(f"transform(sequence(0, {how.trees - 1}), t -> struct(t as tree, substring(sig, t * {step} + 1, {step}) as key))")).alias("x"))
        .select("x.tree", "x.key", "node")
        .repartitionByRange(parts_of(nodes), "tree", "key", "node")
        .sortWithinPartitions("tree", "key", "node")
    )
    walked = scratch.write(through(ordered, _walk(how.base), "kind int, tree int, key binary, a long, b long"), "walk")
    ends = sorted(walked.where("kind in (1, 2)").collect(), key=lambda r: (r["b"], r["kind"]))  # two rows a partition
    seam_pairs, seam_members = [], []
    for left, right in zip(ends[1::2], ends[2::2], strict=False):
        if left["tree"] == right["tree"] and left["key"][: 4 * how.base] == right["key"][: 4 * how.base]:
            if left["a"] != right["a"]:
                seam_pairs.append((min(left["a"], right["a"]), max(left["a"], right["a"])))
            seam_members += [(r["tree"], bytes(r["key"]), r["a"]) for r in (left, right)]
    pairs = walked.where("kind = 0").select("a", "b").unionByName(spark.createDataFrame(seam_pairs, "a long, b long")).distinct()
    pairs = scratch.write(pairs, "pairs")
    texts = scratch.write(_texts(docs, pairs, how), "texts")
    links = scratch.write(_confirm(pairs, texts, how), "confirmed")
    scratch.drop(texts)
    stars = components(links, scratch)

    members = walked.where("kind = 3").select("tree", "key", F.col("a").alias("node")).unionByName(spark.createDataFrame(seam_members, "tree int, key binary, node long")).distinct()
    own = F.coalesce("comp", "node").alias("comp")
    few, many, whole = _regions(members.join(stars, "node", "left").select("tree", "key", "node", own), how, scratch)
    if not many.isEmpty():
        stars = _tied(stars, scratch.write(_blocks(many, docs, how), "blocks"), scratch)
        few, whole = (x.select("region", "node").join(stars, "node", "left").select("region", "node", own) for x in (few, whole))
    if not whole.isEmpty():
        whole = scratch.write(whole.join(_mixed(whole), "region"), "whole")
        stars = _tied(stars, scratch.write(_blocks(whole, docs, how), "blocks"), scratch)
        few = few.select("region", "node").join(stars, "node", "left").select("region", "node", own)
    more = scratch.write(_alike(_pairs(few), nodes, how).join(pairs, ["a", "b"], "left_anti"), "across")
    if not more.isEmpty():
        stars = _tied(stars, scratch.write(_confirm(more, _texts(docs, more, how), how), "confirmed"), scratch)

    named = nodes.join(stars, "node", "left").select("hi", "lo", F.coalesce("comp", "node").alias("comp"))
    joined = rows.select("doc_id", "hi", "lo", "n_shingles").join(named, ["hi", "lo"], "left")
    component = F.when(F.col("n_shingles") > 0, F.col("comp")).otherwise(F.col("doc_id"))
    component = F.when(F.col("doc_id").isNotNull(), component)
    return joined.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))
