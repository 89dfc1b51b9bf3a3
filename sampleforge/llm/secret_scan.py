"""Secret scan behind a trigram inverted index, in DataFrame functions only.

Each rule's regular expression is read once on the driver and turned into a Boolean query over trigrams that every match must
hold (lower case). The index keeps, for blocks of documents, one posting list per such trigram; a rule's query is a tree of
list intersections and unions, and only its candidates are verified with the expression. A rule without mandatory trigrams
(runs of hex digits) is run on every text.

Offsets are code points, end exclusive; within a kind matches are leftmost and do not overlap, and a match whose checked part
is too short is dropped.

Edge cases: null and empty texts have no spans; null ids are scanned like others; rows that repeat an id are each verified on
their own text; an empty table gives an empty result.
"""

from __future__ import annotations

import re._constants as sre
import re._parser as sre_parse
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str
    group: int = 0  # the part whose length counts
    least: int = 0  # characters that part must have
    base: bool = False


# The patterns of the contract, then public token formats.
RULES = (
    Rule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6, True),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20, True),
    Rule("hex", r"[0-9a-f]{24,}", 0, 24, True),
    Rule("privatekey", r"-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----"),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{20,}"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("google", r"AIza[0-9A-Za-z_-]{35}"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("login", r"://[A-Za-z0-9_.-]{1,64}:[A-Za-z0-9_.!-]{6,64}@"),
)

ANY = ("any",)
_MOST = 64


def _both(a, b):
    if a == ANY or b == ANY:
        return b if a == ANY else a
    return ("and", a, b)


def _either(queries):
    return ANY if any(q == ANY for q in queries) else reduce(lambda a, b: a if a == b else ("or", a, b), queries)


def _from_strings(strings: set[str]):
    """What a text must hold if it holds one of the strings."""
    each = []
    for s in sorted(strings):
        grams = sorted({s[i : i + 3] for i in range(len(s) - 2)})
        each.append(reduce(_both, [("tri", g) for g in grams], ANY))
    return _either(each) if each else ANY


def _exact(op, arg) -> set[str] | None:
    """The few strings that a node can match (lower case), or None."""
    if op is sre.LITERAL:
        return {chr(arg).lower()}
    if op is sre.IN and all(o is sre.LITERAL for o, _ in arg) and len(arg) <= 4:
        return {chr(c).lower() for _, c in arg}
    if op is sre.IN and len(arg) == 1 and arg[0][0] is sre.RANGE and arg[0][1][1] - arg[0][1][0] < 4:
        return {chr(c).lower() for c in range(arg[0][1][0], arg[0][1][1] + 1)}
    if op is sre.SUBPATTERN:
        return _exact_all(arg[3])
    if op is sre.BRANCH:
        parts = [_exact_all(x) for x in arg[1]]
        return set().union(*parts) if all(p is not None for p in parts) else None
    if op in (sre.MAX_REPEAT, sre.MIN_REPEAT) and arg[1] <= 8 and (one := _exact_all(arg[2])) is not None:
        out, power = {""} if arg[0] == 0 else set(), {""}
        for k in range(1, arg[1] + 1):
            power = {a + b for a in power for b in one}
            if len(power) + len(out) > _MOST:
                return None
            out |= power if k >= arg[0] else set()
        return out
    return None


def _exact_all(nodes) -> set[str] | None:
    out = {""}
    for op, arg in nodes:
        own = _exact(op, arg)
        if own is None or len(out) * len(own) > _MOST:
            return None
        out = {a + b for a in out for b in own}
    return out


def _query(nodes):
    query, run = ANY, {""}
    for op, arg in nodes:
        own = _exact(op, arg)
        if own is not None and len(run) * len(own) <= _MOST:
            run = {a + b for a in run for b in own}
            continue
        query, run = _both(query, _from_strings(run)), own if own is not None else {""}
        if own is None:
            if op is sre.SUBPATTERN:
                query = _both(query, _query(arg[3]))
            elif op is sre.BRANCH:
                query = _both(query, _either([_query(x) for x in arg[1]]))
            elif op in (sre.MAX_REPEAT, sre.MIN_REPEAT) and arg[0] >= 1:
                query = _both(query, _query(arg[2]))
    return _both(query, _from_strings(run))


def trigram_query(pattern: str):
    """A tree of ("and", a, b), ("or", a, b), ("tri", "abc") and ("any",) that every text with a match satisfies."""
    return _query(sre_parse.parse(pattern))


def trigrams_of(query) -> set[str]:
    return {query[1]} if query[0] == "tri" else set().union(*(trigrams_of(q) for q in query[1:]))


def _key() -> Column:
    return F.coalesce(F.col("doc_id").cast("long"), F.xxhash64("text"))


def build_index(docs: DataFrame, trigrams: list[str], block_docs: int = 2000) -> DataFrame:
    """Posting lists (block, tri, ids) of the trigrams over docs(doc_id, text); a list has at most a block's documents."""
    blocks = max(1, -(-docs.count() // block_docs))
    low = F.lower(F.coalesce(F.col("text"), F.lit("")))
    held = F.filter(F.array(*[F.when(F.contains("low", F.lit(t)), F.lit(t)) for t in trigrams]), lambda x: x.isNotNull())
    rows = docs.select(_key().alias("id"), low.alias("low")).select("id", F.explode(held).alias("tri"))
    return rows.groupBy(F.pmod(F.xxhash64("id"), F.lit(blocks)).alias("block"), "tri").agg(F.collect_set("id").alias("ids"))


def _answer(query, lists: str) -> Column:
    if query[0] == "tri":
        return F.coalesce(F.try_element_at(F.col(lists), F.lit(query[1])), F.array().cast("array<bigint>"))
    both = F.array_intersect if query[0] == "and" else F.array_union
    return both(_answer(query[1], lists), _answer(query[2], lists))


def candidates(index: DataFrame, rules: list[Rule]) -> DataFrame:
    """(id, kinds): for each document that some rule's query accepts, those rules."""
    lists = index.groupBy("block").agg(F.map_from_entries(F.collect_list(F.struct("tri", "ids"))).alias("lists"))
    each = F.array(*[F.struct(F.lit(r.kind).alias("kind"), _answer(trigram_query(r.pattern), "lists").alias("ids")) for r in rules])
    answered = lists.select(F.transform(F.array(F.lit(0)), lambda _: each)[0].alias("c"))  # one evaluation a block; too much code to compile
    return answered.select(F.explode("c").alias("c")).select("c.kind", F.explode("c.ids").alias("id")).groupBy("id").agg(F.collect_set("kind").alias("kinds"))


def _spans(rule: Rule, order: int, text: Column) -> Column:
    """array<struct<start, ord, kind, end>> of a rule's matches: lengths of the pieces between matches give the places."""
    pattern = F.lit(rule.pattern)
    found = F.arrays_zip(
        F.transform(F.split(text, rule.pattern, -1), lambda x: F.length(x)).alias("gap"),
        F.transform(F.regexp_extract_all(text, pattern, F.lit(0)), lambda x: F.length(x)).alias("size"),
        F.transform(F.regexp_extract_all(text, pattern, F.lit(rule.group)), lambda x: F.length(x)).alias("part"),
    )
    kind = "array<struct<start:int,ord:int,kind:string,end:int>>"

    def step(acc, x):
        start = acc["at"] + x["gap"]
        end = start + F.coalesce(x["size"], F.lit(0))
        own = F.struct(start.alias("start"), F.lit(order).alias("ord"), F.lit(rule.kind).alias("kind"), end.alias("end"))
        keep = x["size"].isNotNull() & (x["part"] >= rule.least)
        return F.struct(end.alias("at"), F.when(keep, F.concat(acc["out"], F.array(own))).otherwise(acc["out"]).alias("out"))

    walked = F.aggregate(found, F.struct(F.lit(0).alias("at"), F.array().cast(kind).alias("out")), step)["out"]
    return F.when(text.rlike(rule.pattern), walked).otherwise(F.array().cast(kind))


def find_secrets(docs: DataFrame, rules: tuple[Rule, ...] = RULES, keep: tuple[str, ...] = ("doc_id",), block_docs: int = 2000, broadcast_ids: int = 300_000) -> DataFrame:
    """The columns of `keep`, the text and spans (by start, then rule order) for every row of docs(doc_id, text, ...).

    Candidates reach their texts by broadcast up to `broadcast_ids` of them, else by a shuffled join.
    """
    indexed = [r for r in rules if trigram_query(r.pattern) != ANY]
    trigrams = sorted(set().union(*(trigrams_of(trigram_query(r.pattern)) for r in indexed)))
    rows = docs.select(*keep, F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), _key().alias("__id"))
    if indexed:
        found = candidates(build_index(docs.select("doc_id", F.col("text").cast("string")), trigrams, block_docs), indexed)
        found = found.select(F.col("id").alias("__id"), "kinds").persist()
        few = found.limit(broadcast_ids + 1).count() <= broadcast_ids
        rows = rows.join(F.broadcast(found) if few else found, "__id", "left")
    else:
        rows = rows.withColumn("kinds", F.lit(None).cast("array<string>"))
    none = F.array().cast("array<struct<start:int,ord:int,kind:string,end:int>>")
    each = [F.when(F.array_contains("kinds", r.kind) if r in indexed else F.lit(True), _spans(r, i, F.col("text"))).otherwise(none) for i, r in enumerate(rules)]
    return rows.select(*keep, "text", F.array_sort(F.concat(*each)).alias("spans"))


def _is(kind: str):
    return lambda s: s["kind"] == kind


def written(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def secret_digest(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256 and spans for every row."""
    found = find_secrets(docs, rules)
    base = [r.kind for r in rules if r.base]
    counts = [F.size(F.filter("spans", _is(k))).cast("long").alias(f"n_{k}") for k in base]
    digest = F.sha2(written(F.filter("spans", lambda s: s["kind"].isin(base))), 256)
    return found.select("doc_id", *counts, digest.alias("base_sha256"), written(F.col("spans")).alias("spans"))


def redacted(text: Column, spans: Column, mark: str = "[REDACTED]") -> Column:
    """The text with every span, overlapping ones as one, replaced by the mark."""
    zero = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc, s):
        fresh = s["start"] >= acc["at"]
        out = F.when(fresh, F.concat(acc["out"], F.substring(text, acc["at"] + 1, s["start"] - acc["at"]), F.lit(mark))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), out.alias("out"))

    done = F.aggregate(spans, zero, step)
    rest = F.substring(text, done["at"] + 1, F.length(text))
    return F.when(F.size(spans) == 0, text).otherwise(F.concat(done["out"], rest))
