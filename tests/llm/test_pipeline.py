"""The pipeline's stages against plain Python over the smallest tables."""

import re
from collections import Counter

import corpus_pipeline as pipeline
from sampleforge.llm import secret_scan, tiling, toxicity
from sampleforge.llm.common import shingle_set

SF = "/root/testdata/sf0.001"


def plain_secrets(text):
    spans = sorted((m.start(), m.end()) for r in secret_scan.RULES for m in re.finditer(r.pattern, text) if len(m.group(r.group)) >= r.least)
    out, at = [], 0
    for a, b in spans:
        if a >= at:
            out += [text[at:a], "[REDACTED]"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def test_stages_equal_plain_python(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r.doc_id: r.text or "" for r in docs.collect()}
    g = toxicity.Grammar()
    lexicon = toxicity.learn(docs, spark.read.parquet(f"{SF}/labels.parquet").where(toxicity.fold() != 2), g)
    machine, words = toxicity.compose(g), toxicity.word_classes()

    kept = {i: t for i, t in rows.items() if toxicity.score_text(t, lexicon, words, machine, g) < pipeline.TOXIC}
    got = pipeline.toxicity(spark, docs, SF)
    assert got.columns == docs.columns and {r.doc_id: r.text for r in got.collect()} == kept

    sets, gone = {i: set(shingle_set(t, 5).tolist()) for i, t in kept.items()}, set()
    comp = {i: i for i in kept}
    for a in sorted(kept):
        for b in sorted(kept):
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]) and comp[a] != comp[b]:
                x, y = sorted((comp[a], comp[b]))
                comp = {i: x if c == y else c for i, c in comp.items()}
    gone = {i for i, c in comp.items() if i != c}
    docs2 = pipeline.near_duplicate(spark, got, SF).persist()
    kept = {i: t for i, t in kept.items() if i not in gone}
    assert docs2.columns == docs.columns and {r.doc_id: r.text for r in docs2.collect()} == kept

    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    block = tiling.Block(items, tiling.Tiling())
    kept = {i: t for i, t in kept.items() if not block.find(t)}
    docs3 = pipeline.decontamination(spark, docs2, SF).persist()
    assert docs3.columns == docs.columns and {r.doc_id: r.text for r in docs3.collect()} == kept

    kept = {i: plain_secrets(t) for i, t in kept.items()}
    docs4 = pipeline.secrets(spark, docs3, SF).persist()
    assert docs4.columns == docs.columns and docs4.dtypes == docs.dtypes
    assert {r.doc_id: (r.text, r.n_chars) for r in docs4.collect()} == {i: (t, len(t)) for i, t in kept.items()}

    lengths = Counter()
    for r in pipeline.packing(spark, docs4, SF).collect():
        lengths[r.doc_id] += r.length
    assert lengths == Counter({i: len(t.split()) for i, t in kept.items()})
    whole = Counter()
    for r in pipeline.run(spark, SF).collect():
        whole[r.doc_id] += r.length
    assert whole == lengths


def test_stages_take_odd_rows(spark):
    docs = spark.createDataFrame([(1, None, "en", "s", 0, 1.0, "x"), (1, None, "en", "s", 0, 1.0, "x"), (None, "a b", None, None, None, None, None), (2, "", "en", None, 0, None, "y")], "doc_id long, text string, lang string, source string, n_chars long, score double, spans string")
    for frame in (docs, docs.limit(0)):
        for _, stage in pipeline.STAGES[:-1]:
            frame = stage(spark, frame, SF)
            assert frame.columns == docs.columns
        assert pipeline.packing(spark, frame, SF).count() == frame.count()


def test_repeated_ids_lose_no_text(spark):
    """A unique text stays though its id is that of a copy, whatever the partitioning; of equal rows one stays."""
    long = " ".join(f"w{k}" for k in range(60))
    other = " ".join(f"v{k}" for k in range(60))
    rows = [(1, long, "a"), (2, long + " end", "b"), (2, other, "c"), (3, other, "d"), (3, other, "e"), (4, "alone here", "f"), (4, "alone here", "f"), (None, long, "g"), (None, long, "g")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    seen = set()
    for parts in (1, 3, 7):
        got = pipeline.near_duplicate(spark, docs.repartition(parts), SF)
        assert got.columns == docs.columns
        seen.add(tuple(sorted((r.doc_id or 0, r.text, r.source) for r in got.collect())))
    assert len(seen) == 1
    kept = Counter((i, t) for i, t, _ in seen.pop())
    assert kept[1, long] == 1 and kept[4, "alone here"] == 1 and kept[0, long] == 2 and sum(t == other for _, t in kept) == 1 and sum(kept.values()) == 5


def test_stages_need_only_their_own_columns(spark):
    docs = spark.createDataFrame([(1, "a token=abcdefgh b", "s", 1), (2, "clean", "s", 2)], "doc_id long, text string, source string, __text long")
    for _, stage in pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SF)
    assert docs.columns == ["doc_id", "text", "source", "__text"] and {r.text for r in docs.collect()} == {"a [REDACTED] b", "clean"}
    assert pipeline.packing(spark, docs, SF).count() == 2


def test_near_copies_are_caught(spark):
    """Copies with a few words changed, within the threshold: at least nine of ten are caught."""
    import random

    rnd, rows = random.Random(7), []
    for k in range(60):
        own = [f"x{rnd.randrange(500)}" for _ in range(200)]
        rows.append((2 * k, " ".join(own)))
        for _ in range(rnd.randrange(1, 4)):
            own[rnd.randrange(200)] = "changed"
        rows.append((2 * k + 1, " ".join(own)))
    docs = spark.createDataFrame([(i, t, "s") for i, t in rows], "doc_id long, text string, source string")
    kept = {r.doc_id for r in pipeline.near_duplicate(spark, docs, SF).collect()}
    assert {2 * k for k in range(60)} <= kept and sum(2 * k + 1 not in kept for k in range(60)) >= 54
