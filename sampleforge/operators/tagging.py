"""Tags: for each record, which workload queries use it.

A tag is text: the elements of the queries that select the record, in query order, joined by commas. An element is a zero-padded
query id, with the group's code after a colon when the query groups. The empty tag belongs to records no query uses. Tags are a
pure function of the record, so the default is to recompute them in the scan; a side table is there for those who want it.
"""

from __future__ import annotations

import re
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sampleforge.functions.columns import group_code, row_hash
from sampleforge.plans.workload import INTEGERS, Workload

LONG_TAG = 200
WORD = 31  # queries whose flags an integer holds


def join_dims(fact: DataFrame, dims: dict[str, DataFrame], workload: Workload, strategy: str = "auto") -> DataFrame:
    """The fact table with the dimensions that the workload's queries join, by unique keys.

    Left joins keep every fact row once; a query that joins a dimension selects only rows that met one. `strategy` is a
    join hint (broadcast, merge, shuffle_hash) or auto, which leaves the choice to the optimiser's size check.
    """
    out = fact
    for j in workload.joins():
        dim = dims[j.dim].withColumn(f"__met_{j.dim}", F.lit(True))
        out = out.join(dim if strategy == "auto" else dim.hint(strategy), out[j.fact_key] == dim[j.dim_key], "left")
    return out


def condition(q) -> str:
    met = "".join(f" AND __met_{j.dim}" for j in q.joins)
    return f"({q.where}){met}"


def _grouped(df: DataFrame, workload: Workload) -> tuple[DataFrame, dict[tuple[str, ...], str]]:
    """df with one column for each distinct grouping of the workload: the code of the row's group, hashed once however many queries
    group so; codes that df holds (`with_codes`) are taken from there."""
    names = {g: f"__group{i}" for i, g in enumerate(dict.fromkeys(q.group_by for q in workload.queries if q.group_by))}
    code = lambda g: F.col(code_name(g)) if code_name(g) in df.columns else F.expr(group_code(g, INTEGERS))
    return df.withColumns({name: code(g).cast("string") for g, name in names.items()}) if names else df, names


def code_name(group_by: tuple[str, ...]) -> str:
    return "__code_" + "_".join(group_by)


def with_codes(df: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    """df with the group codes of every grouping by some of the columns, for tables that are tagged again and again."""
    every = [g for size in range(1, len(columns) + 1) for g in combinations(sorted(columns), size)]
    return df.withColumns({code_name(g): F.expr(group_code(g, INTEGERS)) for g in every})


def tag_column(workload: Workload, names: dict[tuple[str, ...], str] | None = None, flags: list[Column] | None = None) -> Column:
    def element(q):
        return F.concat(F.lit(f"{q.qid:04d}:"), F.col(names[q.group_by])) if names and q.group_by else F.expr(q.element())

    met = flags or [F.expr(condition(q)) for q in workload.queries]
    parts = [F.when(f, element(q)) for f, q in zip(met, workload.queries, strict=True)]
    return F.concat_ws(",", *parts) if parts else F.lit("")


def word_names(workload: Workload) -> list[str]:
    return [f"__word{i}" for i in range(-(-len(workload.queries) // WORD))]


def flag_words(workload: Workload) -> dict[str, Column]:
    """The queries that select a row, as flags in integers: with the row's groups all that its tag depends on, and far less to
    group and join rows by than the tag's text."""
    out = {}
    for i, name in enumerate(word_names(workload)):
        word = F.lit(0)
        for k, q in enumerate(workload.queries[WORD * i : WORD * (i + 1)]):
            word = word.bitwiseOR(F.when(F.expr(condition(q)), F.lit(1 << k)).otherwise(F.lit(0)))
        out[name] = word
    return out


def tag_words(cells: DataFrame, workload: Workload) -> DataFrame:
    """cells, which have the words of `flag_words` and the columns that queries group by, with the tags of their rows."""
    flags = [F.col(f"__word{k // WORD}").bitwiseAND(F.lit(1 << k % WORD)) != 0 for k in range(len(workload.queries))]
    wide, names = _grouped(cells, workload)
    return wide.withColumn("tag", tag_column(workload, names, flags)).drop(*names.values())


def tag_records(df: DataFrame, workload: Workload, form: str = "list") -> DataFrame:
    """df with its tags: form "list" adds text column `tag`, "bits" words of 62 queries in `tag_bits`, "count" the weighted
    number of uses in `uses` and the plain one in `n_uses`."""
    if form == "list":
        wide, names = _grouped(df, workload)
        return wide.withColumn("tag", tag_column(workload, names)).drop(*names.values())
    flags = [F.coalesce(F.expr(condition(q)), F.lit(False)) for q in workload.queries]
    if form == "bits":
        if any(q.group_by for q in workload.queries):
            raise ValueError("bit vectors are for workloads without groups")
        words = []
        for i in range(0, len(flags), 62):
            word = F.lit(0).cast("long")
            for k, f in enumerate(flags[i : i + 62]):
                word = word.bitwiseOR(F.when(f, F.lit(1 << k).cast("long")).otherwise(F.lit(0).cast("long")))
            words.append(word)
        return df.withColumn("tag_bits", F.array(*words))
    if form == "count":  # arrays, since a sum of hundreds of terms nests too deep for generated code
        weights = F.array_compact(F.array(*[F.when(f, F.lit(q.weight)) for q, f in zip(workload.normalised().queries, flags, strict=True)]))
        counted = df.withColumn("__w", weights)
        return counted.withColumn("uses", F.aggregate("__w", F.lit(0.0), lambda a, x: a + x)).withColumn("n_uses", F.size("__w").cast("long")).drop("__w")
    raise ValueError(form)


_BETWEEN = re.compile(r"(?i)(cast\((\w+) as date\)|\w+) BETWEEN (DATE '[^']+'|[-\d.]+) AND (DATE '[^']+'|[-\d.]+)")


def tag_by_intervals(df: DataFrame, workload: Workload) -> DataFrame:
    """`tag` for workloads of range conditions, by interval lookup: work grows with the columns, not with the queries.

    All bounds of a column cut it into elementary intervals; each has the bit vector of queries whose range covers it. A
    row's vector is the AND over the columns of the vector found by a range lookup (a broadcast of as many rows as bounds).
    """
    ranges: dict[str, list[tuple[int, str, str]]] = {}
    for k, q in enumerate(workload.queries):
        if q.group_by or q.joins:
            raise ValueError("interval tagging is for plain range selections")
        rest = _BETWEEN.sub("", q.where).replace("AND", "").strip()
        if rest not in ("", "true"):
            raise ValueError(f"not a range condition: {q.where}")
        for m in _BETWEEN.finditer(q.where):
            ranges.setdefault(m[1], []).append((k, m[3], m[4]))
    spark, n = df.sparkSession, len(workload.queries)
    words = -(-n // 62) or 1
    out = df.withColumn("__bits", F.array(*[F.lit((1 << min(62, n - 62 * w)) - 1 if n > 62 * w else 0).cast("long") for w in range(words)]))
    for c, (column, own) in enumerate(ranges.items()):
        dates = column.startswith("cast")
        number = f"datediff({column}, DATE '1970-01-01')" if dates else f"cast({column} as double)"
        value = (lambda s: (_day(s))) if dates else float
        limited = {k for k, _, _ in own}
        spans = [(k, value(a), value(b)) for k, a, b in own]
        points = sorted({x for _, a, b in spans for x in (a, b)})
        # Slots alternate between single points and the open gaps between them: slot 2i + 1 is point i, slot 2i the gap before it.
        table = []
        for slot in range(2 * len(points) + 1):
            inside = [k for k in range(n) if k not in limited]
            for k, a, b in spans:
                lo, hi = 2 * points.index(a) + 1, 2 * points.index(b) + 1
                if lo <= slot <= hi:
                    inside.append(k)
            table.append((slot, [sum(1 << (k - 62 * w) for k in inside if 62 * w <= k < 62 * w + 62) for w in range(words)]))
        lookup = spark.createDataFrame(table, f"__slot{c} int, __own{c} array<long>")
        array = F.array(*[F.lit(float(p)) for p in points])
        x = F.expr(number)
        below, at = _place(array, x)
        out = out.withColumn(f"__slot{c}", F.when(x.isNotNull(), 2 * below + at.cast("int"))).join(F.broadcast(lookup), f"__slot{c}", "left")
        merged = F.zip_with("__bits", f"__own{c}", lambda p, q: p.bitwiseAND(F.coalesce(q, F.lit(0).cast("long"))))
        never = F.array(*[F.lit(sum(1 << (k - 62 * w) for k in range(62 * w, min(n, 62 * w + 62)) if k not in limited)).cast("long") for w in range(words)])
        out = out.withColumn("__bits", F.when(F.col(f"__own{c}").isNull(), F.zip_with("__bits", never, lambda p, q: p.bitwiseAND(q))).otherwise(merged)).drop(f"__slot{c}", f"__own{c}")
    names = [F.when(F.expr(f"getbit(__bits[{k // 62}], {k % 62}) = 1"), F.lit(f"{q.qid:04d}")) for k, q in enumerate(workload.queries)]
    return out.withColumn("tag", F.concat_ws(",", *names)).drop("__bits")


def _place(array: Column, x: Column) -> tuple[Column, Column]:
    """How many points lie below x, and whether x is one of them."""
    return F.size(F.filter(array, lambda p: p < x)), F.exists(array, lambda p: p == x)


def _day(text: str) -> float:
    import datetime

    return float((datetime.date.fromisoformat(text.split("'")[1]) - datetime.date(1970, 1, 1)).days)


class TagStore:
    """Tags kept for later: "side" holds (row key, tag) apart from the relation, "inline" a copy of the relation with tags,
    "virtual" nothing. Appending a query rewrites only what the mode holds, which is why "side" is the cheapest to update."""

    def __init__(self, spark: SparkSession, path: str, relation: str, mode: str = "side"):
        if mode not in ("side", "inline", "virtual"):
            raise ValueError(mode)
        self.spark, self.path, self.relation, self.mode, self.version = spark, path, relation, mode, 0
        self.workload: Workload | None = None

    def _path(self) -> str:
        return f"{self.path}/v{self.version}"

    def write(self, df: DataFrame, workload: Workload) -> None:
        self.workload = workload
        if self.mode == "virtual":
            return
        tagged = tag_records(df, workload)
        out = tagged if self.mode == "inline" else tagged.select(F.expr(row_hash(self.relation)).alias("row_key"), "tag").distinct()
        out.write.mode("overwrite").parquet(self._path())

    def read(self, df: DataFrame) -> DataFrame:
        if self.mode == "virtual":
            return tag_records(df, self.workload)
        held = self.spark.read.parquet(self._path())
        if self.mode == "inline":
            return held
        return df.withColumn("row_key", F.expr(row_hash(self.relation))).join(held, "row_key").drop("row_key")

    def append(self, df: DataFrame, query) -> None:
        """Adds one query's element to the tags held."""
        self.workload = Workload((*self.workload.queries, query), self.workload.measures)
        if self.mode == "virtual":
            return
        added = F.concat_ws(",", F.when(F.col("tag") != "", F.col("tag")), F.when(F.expr(condition(query)), F.expr(query.element())))
        held = self.spark.read.parquet(self._path())
        self.version += 1
        if self.mode == "inline":
            held.withColumn("tag", added).write.parquet(self._path())
        else:
            keyed = df.where(condition(query)).select(F.expr(row_hash(self.relation)).alias("row_key"), F.expr(query.element()).alias("e")).distinct()
            joined = held.join(keyed, "row_key", "left")
            joined.select("row_key", F.concat_ws(",", F.when(F.col("tag") != "", F.col("tag")), "e").alias("tag")).write.parquet(self._path())
