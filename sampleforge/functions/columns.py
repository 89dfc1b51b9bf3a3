"""Columns that Spark and DuckDB compute alike: row hashes, group hashes, population values, skewed values.

Each function gives SQL text that both engines accept, apart from the reading of hex digits, which `hash60` writes per dialect.
"""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# What tells the rows of a relation apart, as text that does not depend on how a double prints.
ROW_KEYS = {
    "lineitem": "concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, cast(cast(l_shipdate as date) as string), cast(round(l_extendedprice * 100) as bigint))",
    "orders": "concat_ws('|', o_orderkey, o_custkey)",
    "events": "concat_ws('|', event_id, user_id)",
    "documents": "concat_ws('|', doc_id, source)",
    "conversations": "concat_ws('|', conv_id, turn, role)",
}


def hash60(text: str, dialect: str = "spark") -> str:
    """A 60-bit integer from md5 of a text expression."""
    if dialect == "spark":
        return f"cast(conv({digits60(text)}, 16, 10) as bigint)"
    return f"(('0x' || substr(md5({text}), 1, 15))::bigint)"


def digits60(text: str) -> str:
    """The hex digits of hash60, of which the order is that of the numbers: for comparisons that need no number."""
    return f"substring(md5({text}), 1, 15)"


def row_hash(relation: str, seed: int = 42, dialect: str = "spark") -> str:
    """The permanent random order of a relation's rows: the same on every engine, partitioning and retry."""
    return hash60(f"concat_ws('|', {ROW_KEYS[relation]}, '{seed}')", dialect)


def row_key(relation: str, held: dict[str, str]) -> str:
    """The text that tells rows apart, where columns hold parts of it (column: part)."""
    key = ROW_KEYS[relation]
    for column, part in held.items():
        if part not in key:
            raise ValueError(f"no part of a row's key: {part}")
        key = key.replace(part, column)
    return key


def row_digits(key: str, seed: int = 42) -> str:
    """The digits of row_hash, for Spark, from the text that tells rows apart."""
    return digits60(f"concat_ws('|', {key}, '{seed}')")


def group_code(columns: tuple[str, ...], integers: frozenset[str] = frozenset(), dialect: str = "spark") -> str:
    """The code of a row's group: an integer column stands for itself, everything else is hashed with its position."""
    if len(columns) == 1 and columns[0] in integers:
        return f"cast({columns[0]} as bigint)"
    parts = ", '|', ".join(f"'{i}=', coalesce(cast({'cast(' + c + ' as date)' if c.endswith('date') else c} as string), '~')" for i, c in enumerate(columns))
    return hash60(f"concat({parts})", dialect)


def population(where: str, value: str = "1") -> str:
    """A record's value in the population of a query: the measure where the query selects it, else 0; nulls count as 0."""
    return f"case when {where} then coalesce({value}, 0) else 0 end"


CELLS, RANKS = 4096, 1000


def zipf_values(z: float) -> list[int]:
    """Cents for each of the equal cells of a hash: rank by Zipf(z), values log-even over 900 to 9,000,000 and shuffled against rank."""
    weight = [1 / (r + 1) ** z for r in range(RANKS)]
    total, cum, r, out = sum(weight), weight[0], 0, []
    for c in range(CELLS):
        while cum < total * (c + 0.5) / CELLS and r < RANKS - 1:
            r += 1
            cum += weight[r]
        out.append(round(900 * 10 ** (4 * (r * 389 % RANKS) / (RANKS - 1))))
    return out


def with_skewed_price(df: DataFrame, z: float, relation: str = "lineitem", name: str = "skewed_cents") -> DataFrame:
    """df with a Zipf-skewed value in cents, looked up by a hash of the row (a broadcast of 4096 rows)."""
    table = df.sparkSession.createDataFrame(list(enumerate(zipf_values(z))), f"__cell int, {name} long")
    own = df if "__cell" in df.columns else df.withColumn("__cell", price_cell(relation))
    return own.join(F.broadcast(table), "__cell").drop("__cell")


def price_cell(relation: str = "lineitem") -> Column:
    """The cell of `zipf_values` that a row's price is taken from, whatever the skew."""
    return F.expr(f"cast({row_hash(relation, 7)} % {CELLS} as int)")


def zipf_udf(z: float):
    """The same lookup as an Arrow-batched function of a hash column, for values too many to join."""
    values = zipf_values(z)

    @F.pandas_udf("long")
    def pick(h: pd.Series) -> pd.Series:
        return h.map(lambda x: values[int(x) % CELLS])

    return pick


def key_place(column: str) -> Column:
    """The uniform number, from 0 to 1, that a foreign key is remapped by."""
    return F.expr(f"({hash60(f'cast({column} as string)')} % 1000003 + 0.5) / 1000003")


def skewed_key(column: str, n: int, z: float, place: Column | None = None) -> Column:
    """A foreign key remapped so that its popularity follows Zipf(z) over 1..n (inverse of a continuous Zipf law). `place` is its
    key_place where that is at hand."""
    u = key_place(column) if place is None else place
    if abs(z - 1) < 1e-9:
        rank = F.exp(u * math.log(n + 1))
    else:
        rank = F.pow(1 + u * ((n + 1) ** (1 - z) - 1), F.lit(1 / (1 - z)))
    return F.least(F.lit(n), F.greatest(F.lit(1), F.floor(rank))).cast("long")
