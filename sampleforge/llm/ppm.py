"""Language-model scores by prediction by partial matching over bytes.

The model is a trie of byte contexts up to ``order``, learned from all training documents, with escape counts equal to the number
of distinct symbols of a context and with exclusion: after an escape, symbols that the longer context has seen are left out of
the shorter one. A symbol is a byte of the text with A-Z lower-cased, or the end of the text; contexts start empty at each text.

Counting is one pass (each task sums its own, then a shuffle adds up). As one training set feeds every order, the symbols
excluded after an escape are exactly those of the context escaped from, so each context carries what is left of its shorter
one, and scoring is a few array lookups a byte: seen grams have their finished log probability in a hash table, the rest walk
down the orders.

The order is the same at every size. A trie of up to ``hot_grams`` leaves goes to the tasks by broadcast, whole. Of a larger one
the most frequent leaves are broadcast with their finished log probabilities, and the other grams of a text (each once a text)
meet the trie in a shuffle: it is dealt by the last two symbols of the context, so that orders from two up of a gram are in one
part, and orders 1 and 0, at most 257**2 grams whatever the corpus, go to every part. Both ways give the same scores. Only a
caller that sets ``most_nodes`` asks for a smaller model: then the order is lowered until the trie has no more leaves.

The unigram base needs the count of every word: the ``hot_words`` most frequent are broadcast, all other words meet
their counts in a shuffled join.

Edge cases: null text is empty (one end token); a null id is never held out; repeated rows are scored alike and each trains;
without training documents every symbol has probability 1/257; an empty table gives an empty result.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.llm.common import Scratch, lowered, parts_of, small, through

SYMBOLS, BITS = 257, 9  # 0 ends a text, a byte b is b + 1
_ONE = np.uint64(1)


@dataclass(frozen=True)
class Ppm:
    order: int = 4
    most_nodes: int | None = None  # where set, the order is lowered until the trie has at most so many leaves
    hot_grams: int = 4_000_000  # leaves broadcast at most; the results do not depend on it
    hot_words: int = 200_000
    chunk_bytes: int = 1 << 20


def _chunks(texts: list[bytes], order: int, most: int):
    """(positions of the predicted symbols per text, symbols) for runs of texts; texts are kept apart by `order` zeros."""
    i = 0
    while i < len(texts):
        j, size = i, 0
        while j < len(texts) and (j == i or size + len(texts[j]) <= most):
            size += len(texts[j])
            j += 1
        lengths = np.array([len(t) for t in texts[i:j]], np.int64)
        starts = order + np.concatenate([[0], np.cumsum(lengths[:-1] + order)])
        symbols = np.frombuffer(bytes(order) + bytes(order).join(texts[i:j]) + bytes(order), np.uint8).astype(np.uint64) + _ONE
        gap = np.ones(len(symbols), bool)
        mark = np.zeros(len(symbols) + 1, np.int64)
        mark[starts] += 1
        mark[starts + lengths] -= 1
        gap = np.cumsum(mark[:-1]) == 0
        symbols[gap] = 0
        yield starts, lengths, symbols
        i = j


def _grams(symbols: np.ndarray, order: int) -> np.ndarray:
    """The packed run of order + 1 symbols that ends at each place from `order` on."""
    n = len(symbols) - order
    out = symbols[order:].copy()
    for k in range(1, order + 1):
        out |= symbols[order - k : order - k + n] << np.uint64(BITS * k)
    return out


def _predicted(starts: np.ndarray, lengths: np.ndarray, n: int, order: int) -> np.ndarray:
    """Marks of the grams that end in a text's byte or in its end symbol."""
    mark = np.zeros(n + 1, np.int64)
    mark[starts - order] += 1
    np.subtract.at(mark, starts - order + lengths + 1, 1)
    return np.cumsum(mark[:-1]) > 0


def _merge(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(keys, kind="stable")
    keys, counts = keys[order], counts[order]
    first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1])) if len(keys) else np.empty(0, np.int64)
    return keys[first], np.add.reduceat(counts, first) if len(first) else counts


def corpus_counts(docs: DataFrame, how: Ppm) -> DataFrame:
    """(gram, word, n): one of gram and word is null; the empty word stands for the end of a text."""

    def run(batches):
        keys, counts, words = np.empty(0, np.uint64), np.empty(0, np.int64), Counter()

        def rows(grams, n, some):
            for g, w, c in ((pa.array(grams.astype(np.int64)), pa.nulls(len(grams), pa.binary()), n), (pa.nulls(len(some), pa.int64()), pa.array(list(some), pa.binary()), list(some.values()))):
                for k in range(0, len(g), 1 << 17):
                    yield pa.RecordBatch.from_arrays([g[k : k + (1 << 17)], w[k : k + (1 << 17)], pa.array(c[k : k + (1 << 17)], pa.int64())], ["gram", "word", "n"])

        for batch in small(batches):
            texts = [lowered(t) for t in batch.column(0).to_pylist()]
            for t in texts:
                words.update(t.split())
            words[b""] += len(texts)
            for starts, lengths, symbols in _chunks(texts, how.order, how.chunk_bytes):
                grams = _grams(symbols, how.order)
                own, n = np.unique(grams[_predicted(starts, lengths, len(grams), how.order)], return_counts=True)
                keys, counts = _merge(np.concatenate([keys, own]), np.concatenate([counts, n]))
            if len(words) > 400_000 or len(keys) > 2_000_000:
                yield from rows(keys, counts, words)
                keys, counts, words = keys[:0], counts[:0], Counter()
        yield from rows(keys, counts, words)

    return through(docs.select(F.col("text").cast("string")), run, "gram long, word binary, n long").groupBy("gram", "word").agg(F.sum("n").alias("n"))


class Table:
    """A hash table over 64-bit keys for whole-array lookups: keys that collide move on to the next, smaller level."""

    _FACTORS = tuple(np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA6B0F0F0F0F | 1, 0xFF51AFD7ED558CCD))

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.levels = []
        for factor in self._FACTORS:
            if not len(keys):
                break
            bits = max(4, int(3 * len(keys)).bit_length())
            slot = (keys * factor) >> np.uint64(64 - bits)
            _, first = np.unique(slot, return_index=True)
            held, own = np.full(1 << bits, ~np.uint64(0)), np.zeros(1 << bits, values.dtype)
            held[slot[first]], own[slot[first]] = keys[first], values[first]
            self.levels.append((factor, np.uint64(64 - bits), held, own))
            rest = np.ones(len(keys), bool)
            rest[first] = False
            keys, values = keys[rest], values[rest]
        self.keys, self.values = keys[np.argsort(keys)], values[np.argsort(keys)]  # what collides everywhere

    def find(self, asked: np.ndarray, missing) -> tuple[np.ndarray, np.ndarray]:
        """(value or `missing`, found) for each key asked."""
        out, seen, left = None, None, None
        for factor, shift, held, own in self.levels:
            keys = asked if left is None else asked[left]
            slot = (keys * factor) >> shift
            hit = held[slot] == keys
            if out is None:
                out, seen = np.where(hit, own[slot], own.dtype.type(missing)), hit
                left = np.flatnonzero(~hit)
            else:
                done = left[hit]
                out[done], seen[done] = own[slot[hit]], True
                left = left[~hit]
            if not len(left):
                return out, seen
        if out is None:
            out, seen, left = np.full(len(asked), missing, self.values.dtype), np.zeros(len(asked), bool), np.arange(len(asked))
        if len(self.keys) and len(left):
            at = np.minimum(np.searchsorted(self.keys, asked[left]), len(self.keys) - 1)
            hit = self.keys[at] == asked[left]
            out[left[hit]], seen[left[hit]] = self.values[at[hit]], True
        return out, seen


@dataclass
class Level:
    """One order: counts of grams, and of each context its total, its distinct symbols and what it leaves to the order below."""

    grams: np.ndarray
    n: np.ndarray
    contexts: np.ndarray
    total: np.ndarray
    distinct: np.ndarray
    left_total: np.ndarray | None = None
    left_distinct: np.ndarray | None = None


def _at(keys: np.ndarray, asked: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at = np.minimum(np.searchsorted(keys, asked), max(len(keys) - 1, 0))
    return at, (keys[at] == asked) if len(keys) else np.zeros(len(asked), bool)


class Model:
    """The finished trie: `log_prob` gives log10 probabilities of packed grams.

    Of a part of the trie, which has all grams of some last two context symbols, `low` has the whole trie's order 1.
    """

    def __init__(self, grams: np.ndarray, n: np.ndarray, order: int, low: tuple[np.ndarray, np.ndarray] | None = None):
        self.order, self.levels = order, []
        for k in range(order, -1, -1):
            if k == 1 and low is not None:
                grams, n = low
            grams, n = _merge(grams & np.uint64((1 << (BITS * (k + 1))) - 1), n)
            contexts, first = np.unique(grams >> np.uint64(BITS), return_index=True)
            total = np.add.reduceat(n, first) if len(first) else n
            self.levels.append(Level(grams, n, contexts, total.astype(float), np.diff(np.append(first, len(grams))).astype(float)))
        for i, (upper, lower) in enumerate(zip(self.levels, self.levels[1:], strict=False)):  # levels[0] has the highest order
            k = order - i
            if not len(upper.grams):
                upper.left_total, upper.left_distinct = upper.total, upper.distinct
                continue
            same = lower.n[_at(lower.grams, upper.grams & np.uint64((1 << (BITS * k)) - 1))[0]].astype(float)
            first = np.searchsorted(upper.grams >> np.uint64(BITS), upper.contexts)
            below, _ = _at(lower.contexts, upper.contexts & np.uint64((1 << (BITS * (k - 1))) - 1))
            upper.left_total = lower.total[below] - np.add.reduceat(same, first)
            upper.left_distinct = lower.distinct[below] - upper.distinct
        top = self.levels[0]
        if len(top.grams):
            c, _ = _at(top.contexts, top.grams >> np.uint64(BITS))
            self.table = Table(top.grams, np.log10(top.n / (top.total[c] + top.distinct[c])).astype(np.float32))
        else:
            self.table = Table(top.grams, np.empty(0, np.float32))

    def log_prob(self, grams: np.ndarray) -> np.ndarray:
        out, seen = self.table.find(grams, 0.0)
        rest = np.flatnonzero(~seen)
        if len(rest):
            own, back = np.unique(grams[rest], return_inverse=True)
            out[rest] = self._walk(own)[back]
        return out

    def _walk(self, grams: np.ndarray) -> np.ndarray:
        """Down the orders: escapes multiply until an order has seen the symbol; below all orders symbols are even."""
        out, active = np.zeros(len(grams)), np.arange(len(grams))
        total, distinct = np.full(len(grams), -1.0), np.zeros(len(grams))  # what an escape has left; -1: no context seen yet
        for i, level in enumerate(self.levels):
            k = self.order - i
            g = grams[active] & np.uint64((1 << (BITS * (k + 1))) - 1)
            c, known = _at(level.contexts, g >> np.uint64(BITS))
            first = known & (total[active] < 0)
            total[active[first]], distinct[active[first]] = level.total[c[first]], level.distinct[c[first]]
            at, has = _at(level.grams, g)
            has &= known
            whole = total[active] + distinct[active]
            here = known & (whole > 0)
            hit = here & has
            out[active[hit]] += np.log10(level.n[at[hit]] / whole[hit])
            miss = here & ~has
            out[active[miss]] += np.log10(np.maximum(distinct[active[miss]], 1e-300) / whole[miss])
            if i + 1 < len(self.levels):
                total[active[known]], distinct[active[known]] = level.left_total[c[known]], level.left_distinct[c[known]]
            active = active[~hit]
        even = SYMBOLS - (self.levels[-1].distinct[0] if len(self.levels[-1].distinct) else 0)
        out[active] -= np.log10(max(even, 1))
        return out

    def score(self, texts: list[bytes], chunk: int = 4 << 20) -> list[float]:
        out: list[float] = []
        for starts, lengths, symbols in _chunks(texts, self.order, chunk):
            p = self.log_prob(_grams(symbols, self.order)).astype(float)
            sums = np.concatenate([[0.0], np.cumsum(p)])
            ends = starts - self.order + lengths + 1
            out += (sums[ends] - sums[starts - self.order]).tolist()
        return out


def _fit(counts: DataFrame, how: Ppm) -> tuple[DataFrame, int]:
    """(gram, n) of corpus_counts and their order: the wanted one, or a lower one where `most_nodes` asks for it."""
    order, grams = how.order, counts.where("gram is not null").select("gram", "n")
    while how.most_nodes is not None and order > 1 and grams.count() > how.most_nodes:
        grams = _lower(grams, order - 1)
        order -= 1
    return grams, order


def _lower(grams: DataFrame, order: int) -> DataFrame:
    return grams.groupBy(F.col("gram").bitwiseAND((1 << (BITS * (order + 1))) - 1).alias("gram")).agg(F.sum("n").alias("n"))


def _held(grams: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    held = grams.toArrow()
    return held.column("gram").to_numpy().astype(np.uint64), held.column("n").to_numpy().astype(np.int64)


def train(counts: DataFrame, how: Ppm) -> Model:
    """The whole trie of corpus_counts' grams."""
    grams, order = _fit(counts, how)
    return Model(*_held(grams), order)


@dataclass
class Hot:
    """Finished log probabilities of a large trie's most frequent grams; `sums` also lists what is not among them."""

    order: int
    table: Table

    def sums(self, texts: list[bytes], chunk: int) -> tuple[list[float], list[np.ndarray], list[np.ndarray]]:
        """Per text: the sum over its hot grams, its other grams, and how often it has each."""
        out, grams, times = [], [], []
        for starts, lengths, symbols in _chunks(texts, self.order, chunk):
            asked = _grams(symbols, self.order)
            p, seen = self.table.find(asked, 0.0)
            for a, b in zip((starts - self.order).tolist(), (starts - self.order + lengths + 1).tolist(), strict=True):
                own, n = np.unique(asked[a:b][~seen[a:b]], return_counts=True)
                out.append(float(p[a:b].sum(dtype=np.float64)))
                grams.append(own.astype(np.int64))
                times.append(n)
        return out, grams, times


def _hot(grams: DataFrame, order: int, most: int) -> Hot:
    """The grams of the highest counts, at most `most`; ties at the border are all left out."""
    step = F.floor(F.log2("n") * 16)  # counts in steps, so that few rows come back
    least, total = None, 0
    for r in grams.groupBy(step.alias("step")).count().orderBy(F.desc("step")).collect():
        total += r["count"]
        if total > most:
            break
        least = r["step"]
    contexts = grams.groupBy(F.shiftright("gram", BITS).alias("context")).agg((F.sum("n") + F.count("*")).alias("whole"))
    chosen = grams.where(step >= least if least is not None else F.lit(False)).withColumn("context", F.shiftright("gram", BITS))
    held = chosen.join(contexts, "context").select("gram", F.log10(F.col("n") / F.col("whole")).cast("float").alias("p")).toArrow()
    return Hot(order, Table(held.column("gram").to_numpy().astype(np.uint64), held.column("p").to_numpy().astype(np.float32)))


def _part(parts: int):
    """The part of the trie that has a gram: all grams with the same last two context symbols are in one."""
    return F.pmod(F.xxhash64(F.shiftright("gram", BITS).bitwiseAND((1 << (2 * BITS)) - 1)), F.lit(parts))


def _cold(asked: DataFrame, grams: DataFrame, n_grams: int, order: int, part_grams: int = 250_000) -> DataFrame:
    """(gram, p) for asked(gram), each once, from the trie dealt to parts."""
    low = asked.sparkSession.sparkContext.broadcast(_held(_lower(grams, 1)))
    parts = max(parts_of(asked), -(-n_grams // part_grams))

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        own = left.column("gram").to_numpy()
        if not len(own):
            return pa.table({"gram": pa.array([], pa.int64()), "p": pa.array([], pa.float64())})
        model = Model(right.column("gram").to_numpy().astype(np.uint64), right.column("n").to_numpy().astype(np.int64), order, low.value)
        return pa.table({"gram": pa.array(own, pa.int64()), "p": pa.array(model.log_prob(own.astype(np.uint64)), pa.float64())})

    one, two = (x.withColumn("part", _part(parts)).groupBy("part") for x in (asked, grams))
    return one.cogroup(two).applyInArrow(run, "gram long, p double")


def score(docs: DataFrame, held_out, how: Ppm = Ppm()) -> DataFrame:  # noqa: B008
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score); the boolean column held_out splits docs."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "ppm")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.coalesce(held_out, F.lit(False)).alias("held_out"))
    counts = scratch.write(corpus_counts(rows.where("not held_out"), how), "counts")
    words = counts.where("word is not null").select("word", "n")
    n_train, v_train = (x or 0 for x in words.agg(F.sum("n"), F.count("*")).first())
    whole = n_train + 0.1 * (v_train + 1)
    hot = words.orderBy(F.desc("n"), "word").limit(how.hot_words).toArrow()
    hot_log = dict(zip(hot.column("word").to_pylist(), np.log10((hot.column("n").to_numpy() + 0.1) / whole).tolist(), strict=True))
    never = float(np.log10(0.1 / whole))
    grams, order = _fit(counts, how)
    n_grams = grams.count()
    large = n_grams > how.hot_grams and order > 1
    if large and order < how.order:
        grams = scratch.write(grams, "grams")
    shared = spark.sparkContext.broadcast((_hot(grams, order, how.hot_grams) if large else Model(*_held(grams), order), hot_log))

    def run(batches):
        model, logs = shared.value
        end = logs.get(b"")
        for batch in small(batches):
            texts = [lowered(t) for t in batch.column(2).to_pylist()]
            tokens, known, base, rare = [], [], [], []
            for t in texts:
                own = t.split()
                values = list(map(logs.get, own))
                rest = [w for w, v in zip(own, values, strict=True) if v is None]
                tokens.append(len(own) + 1)
                known.append(len(own) - len(rest) + (end is not None))
                base.append(sum(v for v in values if v is not None) + (never if end is None else end))
                rare.append(rest)
            cold, times = [[]] * len(texts), [[]] * len(texts)
            if large:
                scores, cold, times = model.sums(texts, how.chunk_bytes)
            else:
                scores = model.score(texts, how.chunk_bytes)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), batch.column(3), pa.array(tokens, pa.int64()), pa.array(known, pa.int64()), pa.array(base, pa.float64()), pa.array(scores, pa.float64()), pa.array(rare, pa.list_(pa.binary())), pa.array(cold, pa.list_(pa.int64())), pa.array(times, pa.list_(pa.int64()))],
                ["row", "doc_id", "held_out", "n_tokens", "n_known", "base_score", "score", "rare", "cold", "times"],
            )

    scored = rows.select(F.monotonically_increasing_id().alias("row"), "doc_id", "text", "held_out")
    scored = scratch.write(through(scored, run, "row long, doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double, rare array<binary>, cold array<long>, times array<long>"), "scored")
    met = scored.select("row", F.explode("rare").alias("word")).join(words, "word", "left")
    value = F.coalesce(F.log10((F.col("n") + 0.1) / F.lit(whole)), F.lit(never))
    more = met.groupBy("row").agg(F.sum(value).alias("base"), F.count("n").alias("found"))
    out = scored.drop("rare", "cold", "times").join(more, "row", "left")
    if large:
        asked = scored.select("row", F.explode(F.arrays_zip("cold", "times")).alias("x")).select("row", F.col("x.cold").alias("gram"), F.col("x.times").alias("times"))
        found = scratch.write(_cold(asked.select("gram").distinct(), grams, n_grams, order), "cold")
        rest = asked.join(found, "gram").groupBy("row").agg(F.sum(F.col("times") * F.col("p")).alias("rest"))
        out = out.join(rest, "row", "left").withColumn("score", F.col("score") + F.coalesce("rest", F.lit(0.0)))
    return out.select("doc_id", "held_out", "n_tokens", (F.col("n_known") + F.coalesce("found", F.lit(0))).alias("n_known"), F.lit(n_train).cast("long").alias("train_tokens"), (F.col("base_score") + F.coalesce("base", F.lit(0.0))).alias("base_score"), "score")


def adaptive_log_prob(text: str | None, order: int = 4) -> float:
    """log10 probability of one text under a model that starts empty and learns each symbol after coding it."""
    data = [b + 1 for b in lowered(text)] + [0]
    trie: dict[tuple[int, ...], Counter] = {}
    past: list[int] = [0] * order
    total = 0.0
    for s in data:
        p, barred = 1.0, set()
        for k in range(order, -1, -1):
            seen = {x: c for x, c in trie.get(tuple(past[order - k :]), {}).items() if x not in barred}
            if not seen:
                continue
            whole = sum(seen.values()) + len(seen)
            if s in seen:
                p *= seen[s] / whole
                break
            p *= len(seen) / whole
            barred |= seen.keys()
        else:
            p /= max(1, SYMBOLS - len(barred))
        total += float(np.log10(p))
        for k in range(order + 1):
            trie.setdefault(tuple(past[order - k :]), Counter())[s] += 1
        past = [*past[1:], s]
    return total


def adaptive_scores(docs: DataFrame, order: int = 4) -> DataFrame:
    """(doc_id, score): each text coded by itself, without any corpus."""

    def run(batches):
        for batch in small(batches):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([adaptive_log_prob(t, order) for t in batch.column(1).to_pylist()], pa.float64())], ["doc_id", "score"])

    return through(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), run, "doc_id long, score double")
