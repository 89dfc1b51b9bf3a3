"""Toxicity by a weighted finite-state pattern grammar.

Four transducers work clause by clause:

* the lexicon maps a word to a class: insult stems (learned from labels), threat stems with any inflection, target, negation and
  report words (fixed lists), clause end, other;
* the target transducer reads a clause from its end and tells whether it names a target anywhere, before or after the hit;
* the polarity transducer follows the clause and marks each insult or threat as plain, negated or reported;
* the scoring transducer weighs marked words, more when the clause names a target. The last three are composed on the driver into one
  small table.

A document's score is ``1 - 2**-s`` with s the sum of its clause weights, so one plain insult scores 0.5, and one that is only
denied or quoted stays under 0.3; a threat without a target stays under 0.3 too.

Learning: at most ``fit_rows`` labelled rows of each class (those of least hash of the id, a documented bound) give document
counts of word stems; near copies among them count once.  A stem enters the lexicon when its log odds reach ``least_odds``.

Edge cases: null or empty text scores 0; without labelled rows the lexicon is empty and every score is 0; null ids score like
others and are not held out; repeated rows score alike; labels with null ids or values are not learned from.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.llm.common import LOWER, lowered, shingle_hashes, small, through, word_hashes

# Function words of the grammar.
TARGETS = "you your yours he she they them him her his their we us these those du ihr sie er dein euch tu vous il elle ils elles tú usted ustedes él ella ellos".split()
NEGATIONS = "not no never isn't aren't wasn't don't nobody without nicht kein keine nie niemals ne pas jamais aucun nunca jamás ningún sin".split()
REPORTS = "said says wrote called reported quoted claimed sagte schrieb nannte dit écrit appelé dijo escribió llamó".split()
THREATS = "kill murder destroy strangl töten tötet ermord matar tuerai tuer".split()  # with any ending

INSULT, THREAT, TARGET, NEGATION, REPORT, END, OTHER = range(7)
_SPACED = bytes(LOWER[b] if chr(b).isalnum() or b in b"'" or b >= 128 else 32 for b in range(256))
_TOKEN = re.compile(rb"[a-z0-9'\x80-\xff]+|[.!?;\n]")


@dataclass(frozen=True)
class Grammar:
    fit_rows: int = 2500  # labelled rows of each class that are learned from
    least_odds: float = 3.5
    least_docs: int = 3
    sure_docs: int = 40  # documents from which a stem has its full weight; with few, one hit alone stays under 0.3
    shortest: int = 4  # bytes of a stem
    longest: int = 8
    negated: float = 0.15
    reported: float = 0.25
    aimed: float = 1.5  # factor when the clause names a target
    reach: int = 4  # words over which a negation holds


def _polarity(reach: int) -> dict[tuple[int, int], tuple[int, str | None]]:
    """(state, class) -> (state, mark). State 0 plain, 1..reach words left under negation, reach + 1 reported."""
    told, arcs = reach + 1, {}
    for s in range(reach + 2):
        mark = "told" if s == told else "denied" if s else "plain"
        on = told if s == told else max(0, s - 1)
        for c in range(7):
            arcs[s, c] = (on, None)
        arcs[s, INSULT], arcs[s, THREAT] = (on, f"{mark} insult"), (on, f"{mark} threat")
        arcs[s, TARGET] = (on, "target")
        arcs[s, NEGATION] = (s if s == told else reach, None)
        arcs[s, REPORT], arcs[s, END] = (told, None), (0, "end")
    return arcs


def _weight(g: Grammar, mark: str | None, target: bool) -> float:
    """What a mark weighs in a clause that names a target, or none."""
    if mark is None or " " not in mark:
        return 0.0
    polarity, kind = mark.split()
    return {"plain": 1.0, "denied": g.negated, "told": g.reported}[polarity] * (g.aimed if target else 1.0 if kind == "insult" else 0.4)


def compose(g: Grammar) -> tuple[np.ndarray, np.ndarray]:
    """Next state by [state, class], and weight by [target, state, class]."""
    n = g.reach + 2
    step, weight = np.zeros((n, 7), int), np.zeros((2, n, 7))
    for (s, c), (to, mark) in _polarity(g.reach).items():
        step[s, c] = to
        for target in (0, 1):
            weight[target, s, c] = _weight(g, mark, bool(target))
    return step, weight


def _stems(word: bytes, g: Grammar) -> list[bytes]:
    return [word[:k] for k in range(g.shortest, min(len(word), g.longest) + 1)]


def learn(docs: DataFrame, labels: DataFrame, g: Grammar) -> dict[bytes, float]:
    """Stem -> weight from labelled rows (doc_id, toxic); rows to leave out must have been left out of labels."""
    named = labels.select(F.col("doc_id").cast("long"), F.col("toxic").cast("int").alias("toxic")).where("doc_id is not null and toxic in (0, 1)")
    picks = [named.where(F.col("toxic") == c).orderBy(F.xxhash64("doc_id"), "doc_id").limit(g.fit_rows) for c in (0, 1)]
    chosen = picks[0].unionByName(picks[1])

    def run(batches):
        for batch in small(batches):
            name, toxic, stems = [], [], []
            for text, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                words = (text or "").encode("utf-8", "surrogatepass").translate(_SPACED).split()
                own = shingle_hashes(word_hashes(words), 3)
                name.append(int(own.min() >> np.uint64(1)) if len(own) else 0)
                toxic.append(t)
                stems.append(list({s for w in set(words) for s in _stems(w, g)}))
            yield pa.RecordBatch.from_arrays([pa.array(name, pa.int64()), pa.array(toxic, pa.int32()), pa.array(stems, pa.list_(pa.binary()))], ["name", "toxic", "stems"])

    texts = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).join(F.broadcast(chosen), "doc_id")  # 2 * fit_rows ids
    seen = through(texts.select("text", "toxic"), run, "name long, toxic int, stems array<binary>").groupBy("name", "toxic").agg(F.first("stems").alias("stems"))
    counts = seen.select("name", "toxic", F.explode("stems").alias("stem")).groupBy("stem").agg(F.sum("toxic").alias("pos"), F.sum(1 - F.col("toxic")).alias("neg"))
    totals = seen.agg(F.sum("toxic"), F.sum(1 - F.col("toxic"))).first()
    p, n = totals[0] or 0, totals[1] or 0
    odds = F.log((F.col("pos") + 0.5) / (p + 1)) - F.log((F.col("neg") + 0.5) / (n + 1))
    found = counts.where(F.col("pos") >= g.least_docs).withColumn("odds", odds).where(F.col("odds") >= g.least_odds).collect()  # stems of at most 2 * fit_rows texts
    lexicon: dict[bytes, float] = {}
    for row in sorted(found, key=lambda r: (-round(r["odds"], 6), len(r["stem"]), bytes(r["stem"]))):  # the purest of a chain of stems stands for it
        stem = bytes(row["stem"])
        if not any(stem.startswith(s) or s.startswith(stem) for s in lexicon):
            lexicon[stem] = min(1.0, row["odds"] / 5) * min(1.0, 0.35 + 0.65 * row["pos"] / g.sure_docs)
    return lexicon


def score_text(text: str | None, lexicon: dict[bytes, float], words: dict[bytes, int], machine: tuple[np.ndarray, np.ndarray], g: Grammar) -> float:
    step, weight = machine
    heads = {s[: g.shortest] for s in lexicon}
    return _score(lowered(text), lexicon, words, heads, step.tolist(), weight.tolist(), g)


def _score(low: bytes, lexicon, words, heads, step, weight, g) -> float:
    k = g.shortest
    if not any(w[:k] in heads for w in low.translate(_SPACED).split()) and not any(t in low for t in _THREAT_BYTES):
        return 0.0
    total, clause, target = 0.0, [], 0

    def weighed() -> float:
        state, out = 0, 0.0
        for c, strength in clause:
            out += weight[target][state][c] * strength
            state = step[state][c]
        return out

    for m in _TOKEN.findall(low):
        strength, c = 1.0, words.get(m, OTHER)
        if c == OTHER:
            if m in b".!?;\n":
                c = END
            elif m[:k] in heads and (stem := next((m[:j] for j in range(k, min(len(m), g.longest) + 1) if m[:j] in lexicon), None)):
                c, strength = INSULT, lexicon[stem]
            elif m.startswith(_THREAT_BYTES):
                c = THREAT
        if c == END:
            total, clause, target = total + weighed(), [], 0
        else:
            clause.append((c, strength))
            target |= c == TARGET
    return 1 - math.pow(2, -(total + weighed()))


_THREAT_BYTES = tuple(t.encode() for t in THREATS)


def word_classes() -> dict[bytes, int]:
    return {lowered(w): c for c, ws in ((TARGET, TARGETS), (NEGATION, NEGATIONS), (REPORT, REPORTS)) for w in ws}


def with_scores(docs: DataFrame, lexicon: dict[bytes, float], g: Grammar = Grammar(), keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:  # noqa: B008
    """The columns of `keep`, and score, for every row of docs(text, ...)."""
    schema = docs.select(*keep).schema.add("score", "double")
    words = word_classes()

    def run(batches):
        heads, (step, weight) = {s[: g.shortest] for s in lexicon}, (x.tolist() for x in compose(g))
        for batch in small(batches):
            scores = [_score(lowered(t), lexicon, words, heads, step, weight, g) for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(scores, pa.float64())], schema.names)

    return through(docs.select(F.col("text").cast("string").alias("__text"), *keep), run, schema)


def fold(doc_id: str = "doc_id", mod: int = 4):
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % mod


def toxicity(docs: DataFrame, labels: DataFrame, g: Grammar = Grammar(), threshold: float = 0.3) -> DataFrame:  # noqa: B008
    """(doc_id, held_out, score, predicted) for every row; labels of held-out ids are never read."""
    lexicon = learn(docs, labels.where(fold() != 2), g)
    scored = with_scores(docs.withColumn("doc_id", F.col("doc_id").cast("long")), lexicon, g)
    return scored.select("doc_id", F.coalesce(fold() == 2, F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
