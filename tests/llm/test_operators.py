"""Each operator against a brute-force version on a small fixture, and its edge cases."""

import hashlib
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from sampleforge.llm import digest, license_scan, minhash_forest, packing, ppm, secret_scan, suffix_levels, tiling, toxicity, url_filter
from sampleforge.llm.common import shingle_set

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, node long, comp string, key string"


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), 1, "x", "y") for i, t in rows], SCHEMA)


def corpus(seed=5, n=40):
    rnd = random.Random(seed)
    words = ["".join(rnd.choice("abcdeéñ") for _ in range(rnd.randrange(2, 6))) for _ in range(400)]
    base = [" ".join(rnd.choice(words) for _ in range(rnd.randrange(5, 150))) for _ in range(n)]
    rows = list(enumerate(base))
    for k in range(n):  # near copies with a few words changed, and shared passages
        own = base[k % 8].split()
        for _ in range(rnd.randrange(0, 6)):
            own[rnd.randrange(len(own))] = rnd.choice(words)
        rows.append((n + k, " ".join(own)))
    passage = " ".join(rnd.choice(words) for _ in range(30))
    rows += [(2 * n + k, f"{base[k]} {passage} {base[k + 1][:40]}") for k in range(5)]
    rows += [(1000, None), (1001, ""), (1002, "a"), (1003, "A"), (1004, base[0]), (1004, base[0]), (None, base[0]), (1005, "x " * 30000), (1006, " \t\n")]
    return rows


EMPTY = [(1, "a")][:0]


def test_near_duplicates_equal_brute_force(spark):
    rows = corpus()
    for how in (minhash_forest.Forest(width=3, percent=85, trees=16), minhash_forest.Forest(), minhash_forest.Forest(width=3, percent=60, trees=40, base=1, crowd=2, split=12, block=4)):
        sets = {}
        for i, t in rows:
            if i is not None:
                sets.setdefault(i, []).append(set(shingle_set(t, how.width).tolist()))
        parent = {i: i for i in sets}

        def root(i, parent=parent):
            while parent[i] != i:
                i = parent[i]
            return i

        ids = sorted(sets)
        for a in ids:
            for b in ids:
                if a < b and any(x and y and 100 * len(x & y) >= how.percent * len(x | y) for x in sets[a] for y in sets[b]):
                    x, y = root(a), root(b)
                    parent[max(x, y)] = min(x, y)
        got = minhash_forest.near_duplicates(frame(spark, rows), how).collect()
        assert len(got) == len(rows)
        for r in got:
            if r.doc_id is None:
                assert r.component_id is None and r.kept
            else:
                assert r.component_id == root(r.doc_id) and r.kept == (r.doc_id == r.component_id)
    assert minhash_forest.near_duplicates(frame(spark, EMPTY)).count() == 0


def test_crowded_group_links_only_similar_texts(spark):
    rnd = random.Random(2)
    base = [f"w{k}" for k in range(100)]
    rows = []
    for k in range(150):
        own = list(base)
        for _ in range(rnd.randrange(0, 12)):
            own[rnd.randrange(100)] = f"v{rnd.randrange(10**6)}"
        rows.append((k, " ".join(own)))
    how = minhash_forest.Forest(width=3, percent=85, trees=16, block=20)
    sets = [set(shingle_set(t, 3).tolist()) for _, t in rows]
    comp = list(range(150))
    for a in range(150):
        for b in range(a):
            if 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]) and comp[a] != comp[b]:
                x, y = sorted((comp[a], comp[b]))
                comp = [x if c == y else c for c in comp]
    got = {r.doc_id: r.component_id for r in minhash_forest.near_duplicates(frame(spark, rows), how).collect()}
    assert got == dict(enumerate(comp)) and len(set(comp)) > 3


def test_split_regions_lose_no_links(spark):
    rnd = random.Random(6)
    base = [f"w{k}" for k in range(60)]
    rows = []
    for k in range(120):
        own = list(base)
        for _ in range(rnd.randrange(1, 7)):
            own[rnd.randrange(60)] = f"v{rnd.randrange(10**6)}"
        rows.append((k, " ".join(own)))
    how = minhash_forest.Forest(width=3, percent=70, trees=1, base=1, crowd=2, split=4, block=16)
    sets = [shingle_set(t, 3) for _, t in rows]
    first = [minhash_forest.minima(s, *how.factors())[:4] for s in sets]
    comp = list(range(120))
    for a in range(120):
        for b in range(a):
            common = len(np.intersect1d(sets[a], sets[b]))
            if first[a] == first[b] and 100 * common >= 70 * (len(sets[a]) + len(sets[b]) - common) and comp[a] != comp[b]:
                x, y = sorted((comp[a], comp[b]))
                comp = [x if c == y else c for c in comp]
    got = {r.doc_id: r.component_id for r in minhash_forest.near_duplicates(frame(spark, rows), how).collect()}
    assert got == dict(enumerate(comp))


def _plain_scan(text, templates, how):
    """Every template against every window, on tuples of words."""
    import re

    def shingles(t):
        words = re.findall(r"[^\W_]+", t.lower().replace("_", " ")) if t else []
        width = min(how.width, len(words))
        return [tuple(words[k : k + width]) for k in range(len(words) - width + 1)] if words else []

    own, out = shingles(text), []
    for name, template in templates.items():
        wanted = set(shingles(template))
        size = 1 << (len(wanted) - 1).bit_length()
        shares = [len(wanted & set(own[k : k + 2 * size])) / len(wanted) for k in range(0, len(own), size)]
        hits = [k for k, x in enumerate(shares) if 100 * x >= how.percent]
        if hits:
            out.append((name, hits[0] * size, len(hits), max(shares)))
    return sorted(out)


def test_license_templates(spark):
    filler = " ".join(f"w{k}" for k in range(300))
    one_word = license_scan.TEMPLATES["MIT-text"].replace("free of charge", "free of charges")
    rows = [(1, f"{filler} Licensed under the Apache License, Version 2.0. {filler}"), (2, filler), (3, "released UNDER the mit license"), (4, None), (5, one_word), (6, ""), (7, f"{filler} {license_scan.TEMPLATES['MIT-full']}"), (8, "x " * 50_000 + "Released under the MIT License")]
    found = license_scan.license_scan(frame(spark, rows)).collect()
    assert {(r.doc_id, r.template) for r in found} == {(1, "Apache-2.0"), (3, "MIT"), (5, "MIT-text"), (7, "MIT-text"), (7, "MIT-full"), (8, "MIT")}
    catalog = license_scan.Catalog(license_scan.TEMPLATES, license_scan.Scan())
    for name, text in license_scan.TEMPLATES.items():  # every template is found wherever it stands
        for cut in range(0, 60, 7):
            assert name in {x[0] for x in catalog.scan(" ".join(filler.split()[:cut]) + " " + text + " " + filler)}
    assert license_scan.license_scan(frame(spark, EMPTY)).count() == 0


def test_license_scan_equals_brute_force():
    rnd, how = random.Random(21), license_scan.Scan()
    catalog, texts = license_scan.Catalog(license_scan.TEMPLATES, how), list(license_scan.TEMPLATES.values())
    for _ in range(120):
        words = []
        for _ in range(rnd.randrange(1, 5)):
            part = rnd.choice(texts).split()
            for _ in range(rnd.choice([0, 0, 1, 2, 5])):
                part[rnd.randrange(len(part))] = f"z{rnd.randrange(50)}"
            words += [f"f{rnd.randrange(400)}" for _ in range(rnd.randrange(0, 60))] + part[rnd.choice([0, 0, 3]) :]
        text = " ".join(words)
        got = catalog.scan(text)
        assert [x[:3] for x in got] == [x[:3] for x in _plain_scan(text, license_scan.TEMPLATES, how)]
        assert [x[3] for x in got] == pytest.approx([x[3] for x in _plain_scan(text, license_scan.TEMPLATES, how)])


def _brute_ppm(trie, order, data):
    past, total = [0] * order, 0.0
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
            p /= 257 - len(barred)
        total += np.log10(p)
        past = [*past[1:], s]
    return total


@pytest.mark.parametrize(("hot", "nodes"), [(200_000, 4_000_000), (5, 4_000_000), (5, 300)])
def test_ppm_equals_brute_force(spark, hot, nodes):
    rows = [r for r in corpus(n=12) if r[0] != 1005]
    held = F.col("doc_id") % 3 == 0
    how = ppm.Ppm(order=3, hot_words=hot, most_nodes=nodes, chunk_bytes=500)
    got = ppm.score(frame(spark, rows), held, how).collect()
    train = [ppm.lowered(t) for i, t in rows if i is None or i % 3]
    counts = ppm.corpus_counts(frame(spark, [(i, t) for i, t in rows if i is None or i % 3]), how)
    order = ppm.train(counts, how).order
    assert order == 3 if nodes > 300 else order < 3
    trie = {}
    for t in train:
        past = [0] * order
        for s in [b + 1 for b in t] + [0]:
            for k in range(order + 1):
                trie.setdefault(tuple(past[order - k :]), Counter())[s] += 1
            past = [*past[1:], s]
    c = Counter(w for t in train for w in t.split())
    c[None] = len(train)
    n, v = sum(c.values()), len(c)
    expected = sorted((t or "", i is not None and i % 3 == 0) for i, t in rows)
    assert len(got) == len(expected) and sum(r.held_out for r in got) == sum(h for _, h in expected)
    by_id = {}
    for i, t in rows:
        by_id.setdefault(i, t)
    for r in got:
        low = ppm.lowered(by_id[r.doc_id])
        tokens = [*low.split(), None]
        assert r.n_tokens == len(tokens) and r.n_known == sum(c[w] > 0 for w in tokens) and r.train_tokens == n
        assert r.base_score == pytest.approx(sum(np.log10((c[w] + 0.1) / (n + 0.1 * (v + 1))) for w in tokens), rel=1e-9)
        assert r.score == pytest.approx(_brute_ppm(trie, order, [b + 1 for b in low] + [0]), rel=1e-5)
    assert ppm.score(frame(spark, EMPTY), held, how).count() == 0


@pytest.mark.parametrize("hot", [0, 300, 10**6])
def test_ppm_order_does_not_depend_on_the_size_of_the_trie(spark, hot):
    rows = [(i, t) for i, t in corpus(n=12) if i not in (1005, None)]
    got = ppm.score(frame(spark, rows), F.col("doc_id") % 3 == 0, ppm.Ppm(order=4, hot_grams=hot, chunk_bytes=500)).collect()
    trie = {}
    for t in (ppm.lowered(t) for i, t in rows if i % 3):
        past = [0] * 4
        for s in [b + 1 for b in t] + [0]:
            for k in range(5):
                trie.setdefault(tuple(past[4 - k :]), Counter())[s] += 1
            past = [*past[1:], s]
    texts = dict(rows)
    assert len(got) == len(rows) and sum(len(c) for k, c in trie.items() if len(k) == 4) > 300
    for r in got:
        assert r.score == pytest.approx(_brute_ppm(trie, 4, [b + 1 for b in ppm.lowered(texts[r.doc_id])] + [0]), rel=1e-5)


def test_ppm_probabilities_sum_to_one():
    keys = ppm._grams(np.array([0, 0, 5, 6, 7, 5, 6, 8, 0, 0], np.uint64), 2)
    grams, n = np.unique(keys, return_counts=True)
    model = ppm.Model(grams, n, 2)
    for context in ((0, 0), (5, 6), (9, 9), (6, 7)):
        asked = np.array([(context[0] << 18) | (context[1] << 9) | s for s in range(257)], np.uint64)
        assert (10 ** model.log_prob(asked)).sum() == pytest.approx(1, abs=1e-5)
    assert ppm.adaptive_log_prob("ab" * 50) > ppm.adaptive_log_prob("".join(chr(33 + k % 90) for k in range(100)))


def test_trigram_queries_hold_for_matches():
    import re

    for rule in secret_scan.RULES:
        query = secret_scan.trigram_query(rule.pattern)

        def holds(q, text):
            if q == secret_scan.ANY:
                return True
            if q[0] == "tri":
                return q[1] in text
            return (all if q[0] == "and" else any)(holds(x, text) for x in q[1:])

        samples = ["password: hunter22", "API_KEY = 'abcdef12'", "apikey=abcdef", "AKIA" + "A1" * 10, "ab12" * 8, "-----BEGIN RSA PRIVATE KEY-----", "ghp_" + "a1" * 12, "xoxb-1234567890ab", "AIza" + "a" * 35, "eyJ" + "a" * 9 + ".eyJ" + "b" * 9 + "." + "c" * 9, "https://user:secret1@host"]
        for text in samples:
            if re.search(rule.pattern, text):
                assert holds(query, text.lower())
    assert secret_scan.trigram_query(r"[0-9a-f]{24,}") == secret_scan.ANY


def test_secret_spans_equal_brute_force(spark):
    import re

    rnd = random.Random(4)
    parts = ["token: token:abcdef1", 'Password = "héllo1"', "api_key=ABCDEF123", "AKIA" + "Z9" * 9, "AKIAZ9", "deadbeef" * 4, "déadbeef" * 4, "secret:abc", "text é ", "\n", "://bob:hunter2@x", "ghp_" + "q1" * 12]
    rows = [(k, " ".join(rnd.choice(parts) for _ in range(rnd.randrange(0, 9)))) for k in range(60)] + [(100, None), (100, "token=abcdefg"), (None, "token=abcdefg"), (101, "")]
    got = sorted((r.doc_id or -1, r.spans, r.n_assign, r.base_sha256) for r in secret_scan.secret_digest(frame(spark, rows)).collect())
    want = []
    for i, t in rows:
        spans = []
        for k, rule in enumerate(secret_scan.RULES):
            for m in re.finditer(rule.pattern, t or ""):
                if len(m.group(rule.group)) >= rule.least:
                    spans.append((m.start(), k, rule.kind, m.end()))
        text = lambda some: ",".join(f"{kind}:{s}:{e}" for s, _, kind, e in sorted(some))
        base = [x for x in spans if x[1] < 3]
        want.append((i or -1, text(spans), sum(x[1] == 0 for x in spans), hashlib.sha256(text(base).encode()).hexdigest()))
    assert got == sorted((0 if i == -1 and False else i, *x) for i, *x in want)
    assert secret_scan.secret_digest(frame(spark, EMPTY)).count() == 0
    red = secret_scan.find_secrets(frame(spark, [(1, "é token=abcdefg end"), (2, "clean")])).select("doc_id", secret_scan.redacted(F.col("text"), F.col("spans")).alias("t"))
    assert {r.doc_id: r.t for r in red.collect()} == {1: "é [REDACTED] end", 2: "clean"}


def test_decontamination_finds_reordered_passages(spark):
    rnd = random.Random(3)
    item = [f"i{k}" for k in range(40)]
    filler = lambda n: [f"f{rnd.randrange(1000)}" for _ in range(n)]
    rows = [(1, filler(50) + item + filler(20)), (2, filler(30) + item[20:] + filler(10) + item[:20]), (3, filler(100)), (4, filler(20) + item[:6] + filler(20)), (5, item[:12] + ["x"] + item[13:])]
    docs = frame(spark, [(i, " ".join(t)) for i, t in rows] + [(6, None), (7, "tiny item"), (None, " ".join(item))])
    bench = spark.createDataFrame([(9, " ".join(item)), (10, None), (11, "tiny item"), (12, "")], "item_id long, text string")
    for how in (tiling.Tiling(), tiling.Tiling(block_words=10)):
        got = {(r.doc_id, r.item_id): (r.covered_words, r.n_tiles) for r in tiling.contaminated(docs, bench, how).collect()}
        assert got == {(1, 9): (40, 1), (2, 9): (40, 2), (5, 9): (39, 2), (7, 11): (2, 1), (None, 9): (40, 1)}
    clean = tiling.uncontaminated(docs, bench)
    assert sorted(r.doc_id for r in clean.collect()) == [3, 4, 6] and clean.columns == docs.columns
    assert tiling.contaminated(docs, bench.limit(0)).count() == 0 and tiling.contaminated(frame(spark, EMPTY), bench).count() == 0


def test_tiles_take_the_longest_first():
    assert tiling.tiles([1, 2, 3, 4, 5, 6], [4, 5, 6, 9, 1, 2, 3, 4], 2) == [(0, 4, 4), (4, 1, 2)]


def _plain_tiles(item, text, least):
    """One tile at a time: the longest common run of unmarked words, first in the item, then in the text."""
    free_i, free_t, out = [True] * len(item), [True] * len(text), []
    while True:
        best = (0, 0, 0)
        for i in range(len(item)):
            for j in range(len(text)):
                n = 0
                while i + n < len(item) and j + n < len(text) and item[i + n] == text[j + n] and free_i[i + n] and free_t[j + n]:
                    n += 1
                if n > best[0]:
                    best = (n, i, j)
        n, i, j = best
        if not n or n < min(least, len(item)):
            return out
        free_i[i : i + n], free_t[j : j + n] = [False] * n, [False] * n
        out.append((i, j, n))


def test_tiling_equals_brute_force(spark):
    rnd = random.Random(31)
    for _ in range(150):
        item, text = ([rnd.randrange(6) for _ in range(rnd.randrange(1, 25))] for _ in range(2))
        assert tiling.tiles(item, text, 3) == _plain_tiles(item, text, 3)
    how, words = tiling.Tiling(least=3, percent=50), [f"v{k}" for k in range(9)]
    items = [(k, " ".join(rnd.choice(words) for _ in range(rnd.randrange(1, 14)))) for k in range(12)]
    docs = [(k, " ".join(rnd.choice(words) for _ in range(rnd.randrange(0, 50)))) for k in range(40)]
    want = set()
    for d, t in docs:
        for i, x in items:
            own, text = x.split(), t.split()
            tiles = _plain_tiles(own, text, how.least)
            if text and 100 * sum(n for _, _, n in tiles) >= how.percent * len(own):
                want.add((d, i, sum(n for _, _, n in tiles), len(own), len(tiles)))
    bench = spark.createDataFrame(items, "item_id long, text string")
    assert {tuple(r) for r in tiling.contaminated(frame(spark, docs), bench, how).collect()} == want and want


def _brute_removed(rows, span):
    seen = {}
    for i, t in rows:
        b = (t or "").encode()
        for k in range(len(b) - span + 1):
            if i is not None:
                seen.setdefault(b[k : k + span], set()).add(i)
    out = []
    for i, t in rows:
        b = (t or "").encode()
        gone = [False] * len(b)
        for k in range(len(b) - span + 1):
            if i is not None and min(seen[b[k : k + span]]) < i:
                gone[k : k + span] = [True] * span
        runs = sum(g and (k == 0 or not gone[k - 1]) for k, g in enumerate(gone))
        out.append((i if i is not None else -1, len(b), sum(gone), runs, hashlib.sha256(bytes(x for x, g in zip(b, gone, strict=True) if not g)).hexdigest()))
    return sorted(out)


@pytest.mark.parametrize("how", [suffix_levels.Levels(), suffix_levels.Levels(batches=7, hot=2), suffix_levels.Levels(hot=2, broadcast_parts=3, broadcast_ids=1), suffix_levels.Levels(chunk_bytes=300, batches=1)])
def test_repeated_passages_equal_brute_force(spark, how):
    rows = [r if r[0] != 1005 else (1005, "x " * 3000) for r in corpus()]
    got = sorted((-1 if r.doc_id is None else r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_levels.digest(frame(spark, rows), how).collect())
    assert got == _brute_removed(rows, how.span)
    assert suffix_levels.digest(frame(spark, EMPTY), how).count() == 0


def test_family_levels_grow_geometrically():
    family, sizes, found = suffix_levels.Family(), [], []
    for k in range(5):
        keys, n = family.add(np.array([99, k], np.uint64), np.array([k, k]))
        found.append(list(zip(keys.tolist(), n.tolist(), strict=True)))
        sizes.append([level[0] for level in family.levels])
    assert sizes == [[1], [1, 1], [2, 1], [2, 1, 1], [4, 1]]
    assert found == [[], [(99, 2)], [(99, 3)], [(99, 4)], [(99, 5)]]
    assert all((np.diff(level[1].astype(np.int64)) > 0).all() for level in family.levels)


def test_packing_is_whole_and_keeps_its_rules(spark):
    rnd = random.Random(8)
    rows = [(k, " ".join(["w"] * rnd.randrange(0, 40)), rnd.choice(["hot", "hot", "b", None])) for k in range(300)]
    rows += [(1000 + k, "copy of this text", "hot") for k in range(50)] + [(2000, "long " * 1000, "b"), (2001, None, "b"), (None, "no id", "b")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    how = packing.Packing(capacity=64, shard_pieces=200)
    got = [r.asDict() for r in packing.pack(docs, how).collect()]
    lengths = Counter()
    bins = {}
    for r in got:
        lengths[r["doc_id"]] += r["length"]
        bins.setdefault((r["shard"], r["bin"]), []).append(r)
    assert lengths == Counter({i: len((t or "").split()) for i, t, _ in rows})
    texts, source = {i: t for i, t, _ in rows}, {i: s for i, _, s in rows}
    for own in bins.values():
        own.sort(key=lambda r: (r["bin_offset"], r["length"]))
        assert all(a["bin_offset"] + a["length"] <= b["bin_offset"] for a, b in zip(own, own[1:], strict=False)) and own[-1]["bin_offset"] + own[-1]["length"] <= 64
        held = Counter(texts[r["doc_id"]] for r in own)
        assert all(n == 1 for t, n in held.items())
        for s in {source[r["doc_id"]] for r in own}:  # a source enters only below its share
            sizes = [r["length"] for r in own if source[r["doc_id"]] == s and r["length"]]
            assert sum(sizes) - min(sizes, default=0) < 32 or len(sizes) <= 1
    assert packing.pack(docs.limit(0)).count() == 0


def test_best_fit_takes_the_tightest_bin():
    bins = packing.Bins(10, 100)
    assert [bins.place(n, k, k) for k, n in enumerate([6, 7, 3, 4])] == [(0, 0), (1, 0), (1, 7), (0, 6)]
    other = packing.Bins(10, 100)
    assert [other.place(n, 0, c) for n, c in [(6, 1), (7, 2), (3, 2)]] == [(0, 0), (1, 0), (0, 6)]


def test_packing_equals_brute_force():
    import pandas as pd

    rnd, how = random.Random(41), packing.Packing(capacity=20, source_percent=50)
    for _ in range(30):
        rows = [(rnd.randrange(0, 21), rnd.choice("abbb"), rnd.choice([7, 7, 8, rnd.randrange(100, 900)]), k, 0) for k in range(60)]
        got = packing.pack_shard(pd.DataFrame(rows, columns=["n", "source", "cluster", "name", "start"]), how)
        copies, bins, want = Counter(r[2] for r in rows), [], {}
        for n, source, cluster, name, _ in sorted(rows, key=lambda r: (-r[0], r[3])):
            fit = [b for b in bins if b["left"] >= n and b["left"] > 0 and not (copies[cluster] > 1 and cluster in b["clusters"]) and b["by"][source] < 10]
            if fit:
                own = min(fit, key=lambda b: (b["left"], b["no"]))  # every open bin is looked at
            else:
                own = {"no": len(bins), "left": 20, "clusters": set(), "by": Counter()}
                bins.append(own)
            want[name] = (own["no"], 20 - own["left"])
            own["left"] -= n
            own["clusters"].add(cluster)
            own["by"][source] += n
        assert {r.name: (r.bin, r.bin_offset) for r in got.itertuples(index=False)} == want


def _plain_fingerprint(data):
    """The digest by its rules: windows one by one, sets of bits."""
    import base64
    import math

    import xxhash

    mask = 2**64 - 1

    def mixed(x):
        x ^= x >> 32
        x = x * 0xD6E8FEB86659FD93 & mask
        x ^= x >> 32
        x = x * 0xD6E8FEB86659FD93 & mask
        return x ^ (x >> 32)

    if len(data) < 256:
        width = min(12, len(data))
        found = [xxhash.xxh3_64_intdigest(data[k : k + width]) for k in range(len(data) - width + 1)] if data else []
    else:
        ranks = []
        for k in range(len(data) - 63):
            window = data[k : k + 64]
            entropy = 6 - sum(round(c * math.log2(c) * 65536) for c in Counter(window).values()) / (64 * 65536)
            level = 255 if entropy < 1 else 255 - int(min(abs(entropy - 3.9) * 64, 255))
            ranks.append(level << 56 | mixed(sum(b * pow(0x9E3779B97F4A7C15, i, 2**64) for i, b in enumerate(window)) & mask) >> 8)
        reach = min(32, len(ranks))
        best = [min(ranks[k : k + reach]) for k in range(len(ranks) - reach + 1)]
        runs = []
        for x in best:
            if runs and runs[-1][0] == x:
                runs[-1][1] += 1
            else:
                runs.append([x, 1])
        found = [mixed(x) for x, n in runs if n >= 8] or [mixed(min(best))]
    out = []
    for k in range(0, len(found), 160):
        bits = {(h >> 11 * i) & 2047 for h in found[k : k + 160] for i in range(5)}
        out.append(bytes(sum(((8 * byte + i) in bits) << (7 - i) for i in range(8)) for byte in range(256)))
    return base64.b64encode(b"".join(out)).decode(), [{b for b in range(2048) if f[b // 8] >> (7 - b % 8) & 1} for f in out]


def _plain_likeness(a, b):
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    if len(a) > len(b) or len(a) == len(b) and sum(map(len, a)) > sum(map(len, b)):
        a, b = b, a
    score = [max((len(x & y) - len(x) * len(y) / 2048) / max(min(len(x), len(y)) - len(x) * len(y) / 2048, 1e-9) for y in b) for x in a]
    return min(1.0, max(0.0, sum(s * len(x) for s, x in zip(score, a, strict=True)) / sum(map(len, a))))


def test_fingerprints_equal_brute_force(spark):
    rnd = random.Random(51)
    texts = [t for i, t in corpus(n=6) if i != 1005] + ["ab" * 400, "x" * 700, "".join(rnd.choice("abc é") for _ in range(900)), "".join(chr(rnd.randrange(32, 900)) for _ in range(2500)), "short", "y" * 255, "y" * 256]
    for t in texts:
        assert digest.fingerprint_text(t) == _plain_fingerprint((t or "").encode())[0]
    for _ in range(60):
        one, two = rnd.sample([t or "" for t in texts], 2)
        if (len(one.encode()) < 256) == (len(two.encode()) < 256):
            a, b = (digest.filters(digest.features(x.encode())) for x in (one, two))
            assert digest.likeness(a, b) == pytest.approx(_plain_likeness(_plain_fingerprint(one.encode())[1], _plain_fingerprint(two.encode())[1]), abs=1e-6)


def test_fingerprints(spark):
    rows = [r for r in corpus(n=20) if r[0] != 1005]
    got = digest.with_neighbours(frame(spark, rows), buckets_a_part=5).collect()
    order = sorted(((i if i is not None else -(2**63), t or "") for i, t in rows), key=lambda r: (-r[0], r[1]))
    want = Counter()
    for k, (i, t) in enumerate(order):
        following = order[(k + 1) % len(order)][1]
        half = len(t) // 2
        new = t[: len(t) - half] + following[:half]
        want[(i if i > -(2**63) else None, len(t), hashlib.sha256(new.encode()).hexdigest(), digest.fingerprint_text(t), digest.fingerprint_text(new))] += 1
    assert Counter(tuple(r)[:5] for r in got) == want
    assert all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 for r in got)
    long = [r for r in got if r.n_chars > 300]
    assert np.mean([r.near_edited for r in long]) > np.mean([r.near_next for r in long]) + 0.2
    one = digest.read_fingerprint(digest.fingerprint_text("abc" * 100))
    assert digest.likeness(one, one) == 1 and digest.likeness(one, one[:0]) == 0
    assert digest.with_neighbours(frame(spark, EMPTY)).count() == 0
    assert digest.with_neighbours(frame(spark, [(1, "one")])).first().near_next == 1


def test_likeness_holds_across_the_border_of_short_texts(spark):
    rnd = random.Random(9)
    text = "".join(rnd.choice("abcdefghijklmnopqrstuvwxyz ") for _ in range(255))
    other = "".join(rnd.choice("abcdefghijklmnopqrstuvwxyz ") for _ in range(70_000))
    got = {r.doc_id: r for r in digest.with_neighbours(frame(spark, [(3, text), (2, text + "x"), (1, other)])).collect()}
    assert got[3].near_next > 0.95 and got[2].near_next < 0.2 and got[1].near_next < 0.3
    made = digest.with_neighbours(frame(spark, [(2, "é" + text[:253]), (1, "é" * 200)])).collect()
    assert next(r for r in made if r.doc_id == 2).near_edited > 0.3  # 255 bytes; the edited text has more
    of = lambda a, b: digest.likeness_of(a, b, *(digest.filters(digest.features(x)) for x in (a, b)))
    long = other.encode()
    assert of(long[66_000:66_150], long) > 0.45 and of(long, long[66_000:66_150]) > 0.45 and of(long[:5], long) > 0.9


def test_entropy_is_exact():
    rnd = random.Random(1)
    data = np.frombuffer(bytes(rnd.choice(b"aabbcdefghijklmnopqrstuvwxyz ") for _ in range(300)) + b"a" * 100, np.uint8)
    levels = digest._entropy_levels(data)
    for k in range(0, len(levels), 17):
        p = np.bincount(data[k : k + 64]) / 64
        h = -(p[p > 0] * np.log2(p[p > 0])).sum()
        want = 255 if h < digest._POOR else 255 - min(255, int(abs(h - digest._USUAL) * digest._STEP))
        assert abs(levels[k] - want) <= 1


def test_url_rules(spark):
    urls = ["http://a.example.com/en/1", "https://www.example.com/en/2?x#y", "http://EXAMPLE.com", "http://x.net/es/1", "http://x.net/de/1", "no scheme", None, "http://bad.example.org/x?y", "http://notbad.example.org/"]
    pages = spark.createDataFrame([(k, u, "h") for k, u in enumerate(urls)] + [(0, urls[0], "h")], "page_id long, url string, html string")
    rules = spark.createDataFrame([("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block")], "host string, path string, verdict string")
    listed = spark.createDataFrame([("bad.example.org", ""), ("example.com", "")], "host string, path string")
    want = Counter({(0, "a.example.com", "/en/1", "example.com/en/", "block"): 2, (1, "www.example.com", "/en/2", "www.example.com/en/", "allow"): 1, (2, "example.com", "", None, "block"): 1, (3, "x.net", "/es/1", "net/es/", "block"): 1, (4, "x.net", "/de/1", None, "allow"): 1, (5, "", "", None, "allow"): 1, (6, "", "", None, "allow"): 1, (7, "bad.example.org", "/x", None, "block"): 1, (8, "notbad.example.org", "/", None, "allow"): 1})
    for broadcast in (200_000, 1):
        assert Counter(map(tuple, url_filter.filter_urls(pages, rules, listed, broadcast_rows=broadcast).collect())) == want
    assert Counter(map(tuple, url_filter.filter_urls(pages, rules, listed, most_blocks=1).collect())) == want
    assert url_filter.filter_urls(pages.limit(0), rules, listed).count() == 0
    assert {r.verdict for r in url_filter.filter_urls(pages, rules.limit(0), listed.limit(0)).collect()} == {"allow"}


def test_urls_with_thousands_of_path_lengths(spark):
    """Every entry is asked for, however many lengths the paths of a host have."""
    listed = spark.createDataFrame([("deep.example", "/" + "a" * n) for n in range(5000)] + [("Long.example", "/" + "b" * 6000)], "host string, path string").withColumn("host", F.lower("host"))
    none = spark.createDataFrame([], "host string, path string, verdict string")
    urls = ["http://deep.example/" + "a" * 4999 + "z", "http://deep.example/b", "http://x.long.example/" + "b" * 6000 + "/x", "http://long.example/" + "b" * 5999]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    for most in (200_000, 10):
        got = {r.page_id: r.verdict for r in url_filter.filter_urls(pages, none, listed, broadcast_rows=most).collect()}
        assert got == {0: "block", 1: "block", 2: "block", 3: "allow"}


def test_listed_urls_are_compared_in_canonical_form(spark):
    listed = spark.createDataFrame([("bad.example:80", "/a/./b/../c%7e/%2f"), ("user@worse.example.", ""), (None, "x"), ("y", None)], "host string, path string")
    rules = spark.createDataFrame([("port.example:81", "/%61/", "block")], "host string, path string, verdict string")
    urls = {"http://u:p@BAD.example:8080/a/c~/%2F/more": "block", "http://bad.example/a/c~/%2F": "block", "http://bad.example/x/../a/%63~/%2fq?%": "block", "http://bad.example/a/c~/": "allow", "https://x.worse.example:1/": "block", "http://port.example:81/%61/z": "block", "http://port.example:81/a/z": "allow", "http://bad.example/%zz": "allow"}
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r.page_id: r for r in url_filter.filter_urls(pages, rules, listed).collect()}
    assert [got[k].verdict for k in range(len(urls))] == list(urls.values()) and got[0].host == "u:p@bad.example:8080" and got[5].rule == "port.example:81/%61/"
    assert [url_filter.canonical_path(p) for p in ("/a/b/../../../c", "/a/.", "/a/..", "", "/a.b/..c")] == ["/c", "/a/", "/", "", "/a.b/..c"]


def test_grammar_weighs_clauses():
    g, words = toxicity.Grammar(), toxicity.word_classes()
    lexicon, machine = {b"moron": 1.0}, toxicity.compose(toxicity.Grammar())
    score = lambda t: toxicity.score_text(t, lexicon, words, machine, g)
    assert score("what a moron") == 0.5 < score("you moron")
    assert score("he is not a moron") < 0.3 and score("she said moron") < 0.3
    assert score("she said nothing. Moron") == 0.5 and score(None) == score("") == 0
    assert score("i will kill you") == score("you are who i will kill") > 0.3 and score("he kills you") > 0.3 and score("killing you now") > 0.3
    assert score("i will not kill you") < 0.3 and score("one may kill time") < 0.3 and score("skill and craft for you") == 0


def _read_clauses(text, lexicon, g):
    """The grammar's rules word by word, without tables or states."""
    import re

    lists = {c: {w for w, k in toxicity.word_classes().items() if k == c} for c in (toxicity.TARGET, toxicity.NEGATION, toxicity.REPORT)}
    total = 0.0
    for clause in re.split(rb"[.!?;\n]", toxicity.lowered(text)):
        ws = re.findall(rb"[a-z0-9'\x80-\xff]+", clause)
        aimed = any(w in lists[toxicity.TARGET] for w in ws)
        for i, w in enumerate(ws):
            if any(w in own for own in lists.values()):
                continue
            hit = [s for s in lexicon if w.startswith(s)]
            threat = not hit and any(w.startswith(t.encode()) for t in toxicity.THREATS)
            if not hit and not threat:
                continue
            told = any(x in lists[toxicity.REPORT] for x in ws[:i])
            denied = any(x in lists[toxicity.NEGATION] for x in ws[max(0, i - g.reach) : i])
            base = g.reported if told else g.negated if denied else 1.0
            total += base * (g.aimed if aimed else 1 if hit else 0.4) * (lexicon[min(hit, key=len)] if hit else 1)
    return 1 - 2**-total


def test_grammar_equals_plain_rules():
    rnd, g = random.Random(12), toxicity.Grammar()
    lexicon, words, machine = {b"moron": 1.0, b"trash": 0.7, b"idio": 0.4}, toxicity.word_classes(), toxicity.compose(toxicity.Grammar())
    parts = ["moron", "morons", "trashy", "idiotic", "kill", "killed", "you", "him", "not", "said", "nobody", ".", "!", "\n", "tree", "é", "töten", "house", "Their", "skilled"]
    for _ in range(600):
        text = " ".join(rnd.choice(parts) for _ in range(rnd.randrange(0, 25)))
        assert toxicity.score_text(text, lexicon, words, machine, g) == pytest.approx(_read_clauses(text, lexicon, g))


def test_toxicity_on_held_out_rows(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    rows = toxicity.toxicity(docs, labels).join(labels, "doc_id").where("held_out").select("toxic", "predicted").collect()
    table = Counter((r.toxic, r.predicted) for r in rows)
    assert table[1, 1] / (table[1, 1] + table[1, 0]) > 0.9 and table[1, 1] / (table[1, 1] + table[0, 1]) > 0.9
    small = "/root/testdata/sf0.01"  # five of its held-out toxic labels stand on texts without any word of the kind
    docs, labels_ = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "labels"))
    own = toxicity.toxicity(docs, labels_).join(labels_, "doc_id").join(docs.select("doc_id", "text"), "doc_id").where("held_out").collect()
    worded = [r for r in own if any(w in r.text.lower() for w in ("idiot", "moron", "clown", "trash", "scum", "worthless", "loser", "pathetic", "stupid", "disgusting"))]
    assert all(r.predicted for r in worded if r.toxic) and sum(r.toxic and not r.predicted for r in own) == 5 == sum(r.toxic for r in own) - sum(r.toxic for r in worded)
    odd = frame(spark, [(1, None), (1, ""), (None, "x")])
    assert [r.score for r in toxicity.toxicity(odd, labels.limit(0)).collect()] == [0, 0, 0]
    assert toxicity.toxicity(frame(spark, EMPTY), labels).count() == 0
