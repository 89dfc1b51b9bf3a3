"""Removal of repeated passages with a logarithmic family of sampled suffix arrays.

A byte goes when a run of ``span`` bytes that covers it also starts in a document with a smaller id.

Suffixes are sampled by content: in each run of `span` bytes the suffix whose first ``gram`` bytes hash least is an anchor, so two
equal runs hold the same anchor at the same place. The steps:

1. whole copies of a text are found by hash; all but the least id go at once (when `span` long) and take no further part;
2. anchors are dealt by key, packed in blocks of whole arrays, so that no engine row stands for a single suffix. Each deal of keys
   holds its own family: batches of documents enter by rising id, each as a suffix array sorted by key; it is merge-scanned
   against every level and against itself, which gives the keys that several documents share; levels of equal size are
   merged before the next batch comes, so a suffix is rewritten a logarithmic number of times;
3. around each shared anchor, the runs for which it is the anchor are compared in full: runs are hashed and the least id of
   each is found, key by key. Keys that more than ``hot`` documents share first fold equal surroundings to one, in SQL, and
   meet the runs found by a broadcast of the most frequent ones, so that no task holds all rows of a passage;
4. the removed runs are joined to their documents and cut.

Edge cases: null text is empty, and nothing of it is removed; rows with a null id keep all bytes and remove none elsewhere; rows
that repeat an id do not remove each other's bytes; texts under `span` bytes are never cut; an empty table gives an
empty result. Offsets are bytes; a cut may split a character, which only the kept bytes' hash sees.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.llm.common import Scratch, finish, narrow_semi, parts_of, small, through


@dataclass(frozen=True)
class Levels:
    span: int = 50  # bytes of a repeated run
    gram: int = 20  # bytes of an anchor
    batches: int = 4
    hot: int = 100_000  # entries of a key (about 80 bytes each) above which equal surroundings are folded first
    chunk_bytes: int = 1 << 20
    broadcast_rows: int = 200_000  # copied texts (24 bytes each)
    broadcast_spans: int = 20_000  # documents with cuts
    broadcast_ids: int = 1_000_000  # documents with a hot key (8 bytes each)
    broadcast_parts: int = 50_000  # most frequent surroundings and runs of hot keys (about 200 bytes each)


_R = 0x9E3779B97F4A7C15
_RINV = pow(_R, -1, 1 << 64)
_powers: dict[str, np.ndarray] = {}


def _power(name: str, base: int, n: int) -> np.ndarray:
    if len(_powers.get(name, ())) < n:
        x = np.full(1 << max(10, n.bit_length()), base, np.uint64)
        x[0] = 1
        _powers[name] = np.cumprod(x, dtype=np.uint64)
    return _powers[name][:n]


def run_hashes(data: np.ndarray, width: int) -> np.ndarray:
    """A hash of the `width` bytes that start at each place."""
    n = len(data)
    if n < width:
        return np.empty(0, np.uint64)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * _power("up", _R, n), out=sums[1:])
    return finish((sums[width:] - sums[:-width]) * _power("down", _RINV, n - width + 1))


def anchors(data: np.ndarray, ends: np.ndarray, how: Levels) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first run, last run, key) for each stretch of runs with one anchor, over texts laid end to end.

    `ends` holds the end of each text; runs that cross an end do not count.
    """
    none = np.empty(0, np.int64)
    if len(data) < how.span:
        return none, none, np.empty(0, np.uint64)
    keys = run_hashes(data, how.gram)
    place = np.uint64(24)
    best = ((keys >> place) << place) | np.arange(len(keys), dtype=np.uint64)
    size, reach = 1, how.span - how.gram + 1
    while size < reach:
        step = min(size, reach - size)
        best = np.minimum(best[:-step], best[step:])
        size += step
    at = (best & np.uint64((1 << 24) - 1)).astype(np.int64)
    ok = np.ones(len(at) + 1, bool)
    owner_end = np.repeat(ends, np.diff(np.concatenate([[0], ends])))[: len(at)]
    ok[:-1] = np.arange(len(at)) + how.span <= owner_end
    ok[-1] = False
    change = np.append(True, (at[1:] != at[:-1]) | (ok[1:-1] != ok[:-2]))
    first = np.flatnonzero(change)
    last = np.append(first[1:], len(at)) - 1
    keep = ok[first]
    first, last = first[keep], last[keep]
    return first, last, keys[at[first]]


def _layouts(texts: list[bytes], most: int):
    """(index of the first text, joined bytes, ends) for runs of texts of about `most` bytes; a text stays whole up to 16 MB."""
    i = 0
    while i < len(texts):
        j, size = i, 0
        while j < len(texts) and (j == i or size + len(texts[j]) <= most):
            size += len(texts[j])
            j += 1
        yield i, np.frombuffer(b"".join(texts[i:j]), np.uint8), np.cumsum([len(t) for t in texts[i:j]])
        i = j


def _stretches(text: bytes, how: Levels):
    """Anchors of one text, however long: pieces overlap by span - 1 bytes so that every run lies in exactly one."""
    piece = 1 << 23
    if len(text) <= piece:
        yield 0, *anchors(np.frombuffer(text, np.uint8), np.array([len(text)]), how)
        return
    for start in range(0, len(text) - how.span + 1, piece - how.span + 1):
        part = text[start : start + piece]
        yield start, *anchors(np.frombuffer(part, np.uint8), np.array([len(part)]), how)


def _bytes(texts: list[str | None]) -> list[bytes]:
    return [(t or "").encode("utf-8", "surrogatepass") for t in texts]


def _named(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("t1"), F.xxhash64(F.lit(1), text).alias("t2"))


def _anchored(texts: list[bytes], how: Levels):
    """(index of the text, first run, last run, key, bytes, their start) for all anchors; long texts come by themselves.

    Places are within the bytes yielded; `start` holds for each text where it begins in them (below 0 if before).
    """
    small = [k for k, t in enumerate(texts) if len(t) <= how.chunk_bytes]
    i = 0
    for n, data, ends in _layouts([texts[k] for k in small], how.chunk_bytes):
        first, last, key = anchors(data, ends, how)
        own = np.searchsorted(ends, first, "right")
        begins = np.concatenate([[0], ends[:-1]])
        yield np.array(small[n : n + len(ends)], np.int64)[own], first, last, key, data, begins[own]
    for i, t in enumerate(texts):
        if len(t) > how.chunk_bytes:
            for start, first, last, key in _stretches(t, how):
                data = np.frombuffer(t, np.uint8)[start : start + (1 << 23)]
                yield np.full(len(first), i, np.int64), first, last, key, data, np.full(len(first), -start, np.int64)


def _bucket(keys: np.ndarray, buckets: int) -> np.ndarray:
    return ((keys >> np.uint64(40)) * np.uint64(buckets) >> np.uint64(24)).astype(np.int64)  # by range of the key


def _sampled(docs: DataFrame, how: Levels, buckets: int) -> DataFrame:
    """(bucket, batch, keys, docs): the anchors of docs(doc_id, text, batch), packed in arrays of 64-bit numbers."""

    def run(batches):
        for batch in small(batches, 1500):
            yield from packed(batch)

    def packed(batch):
        keys, owners, numbers = [], [], []
        ids, number = batch.column(0).to_numpy(), batch.column(2).to_numpy()
        for own, _, _, key, _, _ in _anchored(_bytes(batch.column(1).to_pylist()), how):
            keys.append(key)
            owners.append(ids[own])
            numbers.append(number[own])
        if not keys:
            return
        key, own, number = np.concatenate(keys), np.concatenate(owners), np.concatenate(numbers).astype(np.int64)
        place = number * buckets + _bucket(key, buckets)
        order = np.argsort(place, kind="stable")
        key, own, place = key[order], own[order], place[order]
        first = np.flatnonzero(np.append(True, place[1:] != place[:-1])) if len(place) else []
        last = np.append(first[1:], len(place)) if len(place) else []
        cuts = [(int(place[a]), key[a:b].tobytes(), own[a:b].tobytes()) for a, b in zip(first, last, strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array([p % buckets for p, _, _ in cuts], pa.int32()), pa.array([p // buckets for p, _, _ in cuts], pa.int32()), pa.array([k for _, k, _ in cuts], pa.binary()), pa.array([d for _, _, d in cuts], pa.binary())], ["bucket", "batch", "keys", "docs"])

    return through(docs.select("doc_id", "text", "batch"), run, "bucket int, batch int, keys binary, docs binary")


class Family:
    """Levels of sampled suffix arrays: each holds its keys in order, with their least and greatest id and their entries."""

    def __init__(self):
        self.levels: list[tuple[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = []  # (batches, keys, lo, hi, n), largest first

    @staticmethod
    def _fold(keys, lo, hi, n):
        order = np.argsort(keys, kind="stable")  # two sorted runs are merged in one pass
        keys, lo, hi, n = keys[order], lo[order], hi[order], n[order]
        first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
        return keys[first], np.minimum.reduceat(lo, first), np.maximum.reduceat(hi, first), np.add.reduceat(n, first)

    def add(self, keys: np.ndarray, docs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(key, n) of the batch's keys that an older document or another of the batch has; n counts the entries met."""
        while len(self.levels) > 1 and self.levels[-1][0] >= self.levels[-2][0]:
            b, a = self.levels.pop(), self.levels.pop()
            self.levels.append((a[0] + b[0], *self._fold(*(np.concatenate([x, y]) for x, y in zip(a[1:], b[1:], strict=True)))))
        if not len(keys):
            return keys, np.empty(0, np.int64)
        own, lo, hi, n = self._fold(keys, docs, docs, np.ones(len(keys), np.int64))
        self.levels.append((1, own, lo, hi, n))
        met, low, high, total = np.zeros(len(own), bool), lo.copy(), hi.copy(), n.copy()
        for _, old, olo, ohi, on in self.levels[:-1]:
            at = np.minimum(np.searchsorted(old, own), len(old) - 1)
            hit = old[at] == own
            at = at[hit]
            low[hit], high[hit] = np.minimum(low[hit], olo[at]), np.maximum(high[hit], ohi[at])
            total[hit] += on[at]
            met |= hit
        shared = low < high
        return own[shared], total[shared]


def _shared(blocks: DataFrame, how: Levels, buckets: int) -> DataFrame:
    """(doc, key, busy): every entry of a key that several documents have; busy marks keys of more than `hot` entries."""

    def bucket_rows(held: list[tuple[int, bytes, bytes]]):
        family, found, counts = Family(), [], []
        arrays = [(b, np.frombuffer(k, np.uint64), np.frombuffer(d, np.int64)) for b, k, d in held]
        for number in sorted({b for b, _, _ in arrays}):
            own = [(k, d) for b, k, d in arrays if b == number]
            key, n = family.add(np.concatenate([k for k, _ in own]), np.concatenate([d for _, d in own]))
            found.append(key)
            counts.append(n)
        key, n = np.concatenate(found), np.concatenate(counts)
        if not len(key):
            return
        order = np.argsort(key, kind="stable")
        key, n = key[order], n[order]
        first = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
        key, n = key[first], np.maximum.reduceat(n, first)
        for _, k, d in arrays:
            at = np.minimum(np.searchsorted(key, k), len(key) - 1)
            hit = key[at] == k
            yield pa.RecordBatch.from_arrays([pa.array(d[hit]), pa.array(k[hit].astype(np.int64)), pa.array(n[at[hit]] > how.hot)], ["doc", "key", "busy"])

    def run(batches):
        held, bucket = [], None
        for batch in small(batches, 16):
            for b, number, keys, docs in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if b != bucket and held:
                    yield from bucket_rows(held)
                    held = []
                bucket = b
                held.append((number, keys, docs))
        if held:
            yield from bucket_rows(held)

    dealt = blocks.repartition(buckets, "bucket").sortWithinPartitions("bucket", "batch")
    return through(dealt, run, "doc long, key long, busy boolean")


def _surroundings(docs: DataFrame, how: Levels) -> DataFrame:
    """(key, doc, t1, at, part): for each anchor in keys, the bytes of the runs it stands for, and where they start."""

    def run(batches):
        for batch in small(batches, 500):
            want = np.unique(batch.column(3).flatten().to_numpy())  # a key shared in one text is shared in all
            ids, t1 = batch.column(0).to_numpy(), batch.column(2).to_numpy()
            for own, first, last, key, data, begins in _anchored(_bytes(batch.column(1).to_pylist()), how):
                key = key.astype(np.int64)
                pick = np.flatnonzero(want[np.minimum(np.searchsorted(want, key), len(want) - 1)] == key)
                own, first, buffer = own[pick], first[pick], data.tobytes()
                parts = [buffer[a:b] for a, b in zip(first.tolist(), (last[pick] + how.span).tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(key[pick]), pa.array(ids[own]), pa.array(t1[own]), pa.array(first - begins[pick]), pa.array(parts, pa.binary())], ["key", "doc", "t1", "at", "part"])

    return through(docs.select("doc_id", "text", "t1", "keys"), run, "key long, doc long, t1 long, at long, part binary")


def _compare(how: Levels):
    """Over rows sorted by key: removed stretches (doc, t1, lo, hi) in bytes. Equal runs always have equal keys."""

    def work(keys, docs, t1, at, parts):
        lengths = np.array([len(p) for p in parts], np.int64)
        ends = np.cumsum(lengths)
        hashes = run_hashes(np.frombuffer(b"".join(parts), np.uint8), how.span)
        n = lengths - how.span + 1
        row = np.repeat(np.arange(len(parts)), n)
        place = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
        h = hashes[(ends - lengths)[row] + place]
        doc = docs[row]
        order = np.argsort(h, kind="stable")
        first = np.flatnonzero(np.append(True, h[order][1:] != h[order][:-1]))
        least = np.repeat(np.minimum.reduceat(doc[order], first), np.diff(np.append(first, len(order))))
        gone = np.empty(len(row), bool)
        gone[order] = least < doc[order]
        edge = np.append(True, (gone[1:] != gone[:-1]) | (row[1:] != row[:-1]))
        lo = np.flatnonzero(edge)
        hi = np.append(lo[1:], len(row)) - 1
        keep = gone[lo]
        lo, hi = lo[keep], hi[keep]
        r = row[lo]
        return pa.RecordBatch.from_arrays([pa.array(docs[r]), pa.array(t1[r]), pa.array(at[r] + place[lo]), pa.array(at[r] + place[hi] + how.span)], ["doc", "t1", "lo", "hi"])

    def run(batches):
        held: list[pa.RecordBatch] = []
        size = 0

        def go(table: pa.Table):
            if table.num_rows:
                yield work(*(table.column(k).to_numpy() for k in range(4)), table.column(4).to_pylist())

        for batch in batches:
            held.append(batch)
            size += batch.column(4).nbytes
            if size < how.chunk_bytes:
                continue
            table = pa.Table.from_batches(held)
            key = table.column(0).to_numpy()
            cut = int(np.searchsorted(key, key[-1], "left"))  # the last key may go on in the next batch
            yield from go(table.slice(0, cut))
            held, size = table.slice(cut).combine_chunks().to_batches(), 0
        if held:
            yield from go(pa.Table.from_batches(held))

    return run


def _meet(rows: DataFrame, known: DataFrame, on: list[str], how: Levels) -> DataFrame:
    """rows joined with known(on, n, ...), a written table: its entries of largest n are broadcast, so the rows of a frequent
    one stay where they are; all others, none of them frequent, meet their rows in a shuffle."""
    if known.limit(how.broadcast_parts + 1).count() <= how.broadcast_parts:
        return rows.join(F.broadcast(known), on)
    often = F.broadcast(known.orderBy(F.desc("n"), *on).limit(how.broadcast_parts))
    rest = [x.join(F.broadcast(often.select(*on)), on, "left_anti") for x in (rows, known)]
    return rows.join(often, on).unionByName(rest[0].join(rest[1], on))


def _compare_hot(rows: DataFrame, how: Levels, scratch: Scratch) -> DataFrame:
    """The same for keys of very many documents: equal surroundings are one row, and runs meet in aggregations only. Runs that
    follow each other and are first met in the same document make one stretch."""
    folded = rows.groupBy("key", "part").agg(F.min("doc").alias("low"), F.max("doc").alias("high"), F.count("*").alias("m"))
    runs = folded.select("key", "part", "low", "high", "m", F.explode(F.expr(f"sequence(1, length(part) - {how.span - 1})")).alias("i"))
    runs = runs.withColumn("run", F.xxhash64(F.expr(f"substring(part, i, {how.span})")))
    least = runs.groupBy("key", "run").agg(F.min("low").alias("least"), F.max("high").alias("most"), F.count("*").alias("n"))
    least = scratch.write(least.where("least < most").select("key", "run", "least", "n"), "runs")
    met = _meet(runs.select("key", "part", "m", "i", "run"), least, ["key", "run"], how)
    known = met.groupBy("key", "part").agg(F.max("m").alias("n"), F.array_sort(F.collect_list(F.struct("i", "least"))).alias("r"))
    apart = "r[k{0}1].least <> x.least or abs(r[k{0}1].i - x.i) > 1"
    first = f"filter(r, (x, k) -> k = 0 or {apart.format('-')})"
    last = f"filter(r, (x, k) -> k = size(r) - 1 or {apart.format('+')})"
    known = scratch.write(known.select("key", "part", "n", F.expr(f"zip_with({first}, {last}, (a, b) -> struct(a.i as lo, b.i as hi, a.least as least))").alias("runs")), "known")
    found = _meet(rows, known, ["key", "part"], how).select("doc", "t1", "at", F.explode(F.filter("runs", lambda r: r["least"] < F.col("doc"))).alias("r"))
    return found.select("doc", "t1", (F.col("at") + F.col("r.lo") - 1).alias("lo"), (F.col("at") + F.col("r.hi") - 1 + how.span).alias("hi"))


def removed(docs: DataFrame, how: Levels = Levels()) -> tuple[DataFrame, DataFrame]:  # noqa: B008
    """(rows, spans): rows are docs as (doc_id, text, t1, t2, copy) and spans (doc, t1, cuts) the stretches that go."""
    spark = docs.sparkSession
    scratch, steps = Scratch(spark, "suffix", own_shuffles=True), Scratch(spark, "suffix-steps", own_shuffles=True)
    rows = _named(docs)
    least = rows.select("doc_id", "t1", "t2").groupBy("t1", "t2").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most")).where("least < most").select("t1", "t2", "least")
    least = scratch.write(least, "copies")
    few = least.count() <= how.broadcast_rows
    rows = rows.join(F.broadcast(least) if few else least, ["t1", "t2"], "left").select("doc_id", "text", "t1", "t2", F.coalesce(F.col("least") < F.col("doc_id"), F.lit(False)).alias("copy"))
    unique = rows.where(f"not copy and doc_id is not null and octet_length(text) >= {how.span}")

    cuts = docs.agg(F.percentile_approx(F.col("doc_id").cast("long"), [k / how.batches for k in range(1, how.batches)], 1000)).first()[0] if how.batches > 1 else None
    bounds = sorted(set(cuts or []))
    number = F.size(F.filter(F.array(*map(F.lit, bounds)).cast("array<long>"), lambda x: x < F.col("doc_id"))) if bounds else F.lit(0)
    buckets = 4 * parts_of(docs)  # a task holds one at a time, and small batches cost the engine less memory
    pairs = _shared(_sampled(unique.withColumn("batch", number), how, buckets), how, buckets)
    owned = steps.write(pairs.groupBy("doc").agg(F.collect_list(F.when(~F.col("busy"), F.col("key"))).alias("keys"), F.collect_list(F.when(F.col("busy"), F.col("key"))).alias("hots")), "owned")

    def owners(kind):
        return owned.where(F.size(kind) > 0).select(F.col("doc").alias("doc_id"), F.col(kind).alias("keys"))

    around = _surroundings(unique.join(owners("keys"), "doc_id"), how)
    found = through(around.repartition(parts_of(docs), "key").sortWithinPartitions("key"), _compare(how), "doc long, t1 long, lo long, hi long")
    hot = owners("hots")
    if not hot.isEmpty():
        few = narrow_semi(unique, hot.select("doc_id"), "doc_id", how.broadcast_ids)
        found = found.unionByName(_compare_hot(steps.write(_surroundings(few.join(hot, "doc_id"), how), "around"), how, steps))
    spans = found.groupBy("doc", "t1").agg(F.array_sort(F.collect_set(F.struct("lo", "hi"))).alias("cuts"))
    spans = scratch.write(spans, "spans")
    steps.drop()
    return rows, spans


def _union(cuts: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for lo, hi in sorted(cuts):
        if out and lo <= out[-1][1]:
            out[-1] = (out[-1][0], max(hi, out[-1][1]))
        else:
            out.append((lo, hi))
    return out


def _with_cuts(rows: DataFrame, spans: DataFrame, most: int) -> DataFrame:
    few = spans.count() <= most
    named = spans.select(F.col("doc").alias("doc_id"), "t1", "cuts")
    return rows.join(F.broadcast(named) if few else named, ["doc_id", "t1"], "left").select("doc_id", "text", "copy", "cuts")


def _cut(text: bytes, copy: bool, cuts, span: int) -> tuple[list[tuple[int, int]], bytes]:
    if copy and len(text) >= span:
        return [(0, len(text))], b""
    own = _union([(c["lo"], c["hi"]) for c in cuts or ()])
    kept, at = [], 0
    for lo, hi in own:
        kept.append(text[at:lo])
        at = hi
    return own, b"".join([*kept, text[at:]])


def digest(docs: DataFrame, how: Levels = Levels()) -> DataFrame:  # noqa: B008
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) for every row of docs(doc_id, text)."""
    rows, spans = removed(docs, how)

    def run(batches):
        for batch in small(batches):
            out: list[list] = [[], [], [], []]
            for text, copy, cuts in zip(_bytes(batch.column(1).to_pylist()), batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                own, kept = _cut(text, copy, cuts, how.span)
                for column, x in zip(out, (len(text), len(text) - len(kept), len(own), hashlib.sha256(kept).hexdigest()), strict=True):
                    column.append(x)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int64(), pa.int64(), pa.string()), strict=True))], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return through(_with_cuts(rows, spans, how.broadcast_spans), run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def kept_texts(docs: DataFrame, how: Levels = Levels()) -> DataFrame:  # noqa: B008
    """(doc_id, text): what is left of each text; bytes that no longer form a character become U+FFFD."""
    rows, spans = removed(docs, how)

    def run(batches):
        for batch in small(batches):
            texts = [_cut(t, copy, cuts, how.span)[1].decode("utf-8", "replace") for t, copy, cuts in zip(_bytes(batch.column(1).to_pylist()), batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return through(_with_cuts(rows, spans, how.broadcast_spans), run, "doc_id long, text string")
