"""Registered queries for the relational operators around the sampling methods: groupings, windows, sets, functions, formats."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sampleforge.functions.columns import CELLS, row_hash, zipf_udf, zipf_values
from sampleforge.functions.tables import shared_root
from sampleforge.operators import tagging
from sampleforge.plans.workload import AggQuery, Join, Workload
from sampleforge.sources import io

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str):
    def add(f):
        QUERIES[f.__name__], SQL[f.__name__] = f, sql
        return f

    return add


def table(s: SparkSession, d: str, name: str) -> DataFrame:
    return s.read.parquet(f"{d}/{name}.parquet")


for _kind in ("csv", "json", "orc"):

    def _again(s, d, kind=_kind):
        """A table written in the format and read again."""
        path = f"{shared_root(s)}/formats-{uuid.uuid4().hex[:10]}"
        out = table(s, d, "customer").select("c_custkey", "c_mktsegment").write
        (out.option("header", "true") if kind == "csv" else out).format(kind).save(f"{path}/customer.{kind}")
        return io.load(s, path, "customer", ["c_custkey", "c_mktsegment"], kind).withColumn("c_custkey", F.col("c_custkey").cast("long"))

    QUERIES[f"source_{_kind}"], SQL[f"source_{_kind}"] = _again, "SELECT c_custkey, c_mktsegment FROM customer"


@query("SELECT o_orderkey, o_orderstatus FROM orders WHERE (o_orderpriority IN ('1-URGENT', '2-HIGH') OR o_totalprice > 400000) AND o_orderstatus LIKE '%F%' AND o_orderdate IS NOT NULL")
def op_predicates(s, d):
    kept = F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") | (F.col("o_totalprice") > 400000)
    return table(s, d, "orders").where(kept & F.col("o_orderstatus").like("%F%") & F.col("o_orderdate").isNotNull()).select("o_orderkey", "o_orderstatus")


_JOINED = "SELECT p_size, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_size"
for _hint in ("broadcast", "merge", "shuffle_hash"):

    def _hinted(s, d, hint=_hint):
        """The star join with its strategy named."""
        w = Workload((AggQuery(0, joins=(Join("part", "l_partkey", "p_partkey"),)),))
        return tagging.join_dims(table(s, d, "lineitem"), {"part": table(s, d, "part")}, w, hint).where("__met_part").groupBy("p_size").agg(F.count("*").alias("n"))

    QUERIES[f"op_join_{_hint}"], SQL[f"op_join_{_hint}"] = _hinted, _JOINED


@query("SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderpriority, o_orderstatus)")
def op_rollup(s, d):
    return table(s, d, "orders").rollup("o_orderpriority", "o_orderstatus").agg(F.count("*").alias("n"))


@query("SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderpriority), (o_orderstatus), ())")
def op_grouping_sets(s, d):
    sets = [[F.col("o_orderpriority")], [F.col("o_orderstatus")], []]
    return table(s, d, "orders").groupingSets(sets, "o_orderpriority", "o_orderstatus").agg(F.count("*").alias("n"))


@query("SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS quarter FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def op_ranking(s, d):
    by = Window.partitionBy("o_custkey")
    own = by.orderBy("o_orderpriority")
    return table(s, d, "orders").select("o_orderkey", F.rank().over(own).alias("r"), F.dense_rank().over(own).alias("dr"), F.ntile(4).over(by.orderBy("o_totalprice", "o_orderkey")).alias("quarter"))


@query("SELECT o_orderkey, round(o_totalprice / sum(o_totalprice) OVER (PARTITION BY o_custkey), 6) AS share FROM orders")
def op_partition_total(s, d):
    return table(s, d, "orders").select("o_orderkey", F.round(F.col("o_totalprice") / F.sum("o_totalprice").over(Window.partitionBy("o_custkey")), 6).alias("share"))


@query("SELECT event_id, lag(event_id, 1, -1) OVER w AS before, lead(event_id, 1, -1) OVER w AS after, sum(round(value * 100)::BIGINT) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS last_three FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def op_sliding_frames(s, d):
    own = Window.partitionBy("user_id").orderBy("ts", "event_id")
    cents = F.round(F.col("value") * 100).cast("long")
    return table(s, d, "events").select("event_id", F.lag("event_id", 1, -1).over(own).alias("before"), F.lead("event_id", 1, -1).over(own).alias("after"), F.sum(cents).over(own.rowsBetween(-2, 0)).alias("last_three"))


_SIDES = ("SELECT l_partkey AS k FROM lineitem WHERE l_discount > 0.08", "SELECT l_partkey AS k FROM lineitem WHERE l_tax < 0.02")
for _name, _op in (("union", "UNION ALL"), ("intersect", "INTERSECT"), ("except", "EXCEPT")):

    def _set(s, d, name=_name):
        a, b = (table(s, d, "lineitem").where(w).select(F.col("l_partkey").alias("k")) for w in ("l_discount > 0.08", "l_tax < 0.02"))
        return {"union": a.unionByName, "intersect": a.intersect, "except": a.subtract}[name](b)

    QUERIES[f"op_{_name}"], SQL[f"op_{_name}"] = _set, f"{_SIDES[0]} {_op} {_SIDES[1]}"


@query("SELECT page_id, lower(split_part(url, '/', 3)) AS host, length(url)::INT AS n, upper(substr(url, 1, 4)) AS scheme, regexp_replace(url, '[0-9]+', '#', 'g') AS shape FROM pages")
def op_string_functions(s, d):
    return table(s, d, "pages").select("page_id", F.lower(F.split_part(F.col("url"), F.lit("/"), F.lit(3))).alias("host"), F.length("url").alias("n"), F.upper(F.substring("url", 1, 4)).alias("scheme"), F.regexp_replace("url", "[0-9]+", "#").alias("shape"))


@query("SELECT o_orderkey, year(o_orderdate)::INT AS y, quarter(o_orderdate)::INT AS q, (o_orderdate::DATE - DATE '1995-01-01')::INT AS days, date_trunc('month', o_orderdate)::DATE::VARCHAR AS month FROM orders")
def op_date_functions(s, d):
    day = F.col("o_orderdate").cast("date")
    return table(s, d, "orders").select("o_orderkey", F.year(day).alias("y"), F.quarter(day).alias("q"), F.datediff(day, F.lit("1995-01-01").cast("date")).alias("days"), F.trunc(day, "month").cast("string").alias("month"))


@query("SELECT s_suppkey, round(ln(abs(s_acctbal) + 1), 6) AS l, round(sqrt(abs(s_acctbal)), 6) AS r, sign(s_acctbal)::DOUBLE AS g, greatest(s_acctbal, 0) AS p FROM supplier")
def op_math_functions(s, d):
    x = F.col("s_acctbal")
    return table(s, d, "supplier").select("s_suppkey", F.round(F.ln(F.abs(x) + 1), 6).alias("l"), F.round(F.sqrt(F.abs(x)), 6).alias("r"), F.signum(x).alias("g"), F.greatest(x, F.lit(0.0)).alias("p"))


@query("SELECT vec_id, len(embedding)::INT AS n, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)), 4) AS sq, len(list_filter(embedding, lambda x: x > 0))::INT AS above FROM embeddings")
def op_array_functions(s, d):
    own = F.transform("embedding", lambda x: x.cast("double") * x.cast("double"))
    return table(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.round(F.aggregate(own, F.lit(0.0), lambda a, x: a + x), 4).alias("sq"), F.size(F.filter("embedding", lambda x: x > 0)).alias("above"))


@query("SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(DISTINCT event_type)::INT AS kinds FROM events GROUP BY user_id")
def op_map_functions(s, d):
    """Counts by type as a map for each user, then read from it."""
    by = table(s, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    held = by.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return held.select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0).cast("long")).alias("clicks"), F.size(F.map_keys("m")).alias("kinds"))


@query("SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_quantity), 6) AS vp, round(corr(l_quantity, l_extendedprice), 6) AS c, round(skewness(l_quantity), 5) AS sk FROM lineitem GROUP BY 1")
def op_statistics(s, d):
    n = F.count("*")
    skew = F.skewness("l_quantity") * F.sqrt(n * (n - 1)) / (n - 2)
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.var_pop("l_quantity"), 6).alias("vp"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("c"), F.round(skew, 5).alias("sk"))


@query(f"SELECT [{','.join(map(str, zipf_values(1.5)))}][(h % {CELLS})::INT + 1]::BIGINT AS cents, count(*) AS n FROM (SELECT {row_hash('lineitem', 7, 'duckdb')} AS h FROM lineitem) GROUP BY 1")
def op_udf(s, d):
    """A vectorised function of a column, in Arrow batches."""
    return table(s, d, "lineitem").select(zipf_udf(1.5)(F.expr(row_hash("lineitem", 7))).alias("cents")).groupBy("cents").agg(F.count("*").alias("n"))


@query("SELECT o_orderpriority, round(exp(avg(ln(o_totalprice))), 4) AS mean FROM orders GROUP BY 1")
def op_udaf(s, d):
    """A grouped aggregate written in Python: the geometric mean."""
    @F.pandas_udf(T.DoubleType())
    def geometric(x: pd.Series) -> float:
        return float(np.exp(np.log(x).mean()))

    return table(s, d, "orders").groupBy("o_orderpriority").agg(F.round(geometric("o_totalprice"), 4).alias("mean"))


@query("SELECT coalesce(toxic, -1)::INT AS mark, count(*) AS n, count(quality) AS known, count(DISTINCT quality) AS kinds FROM documents LEFT JOIN labels USING (doc_id) GROUP BY 1")
def op_nulls(s, d):
    """Missing partners are null: kept by the join, left out of counts of a column, named by coalesce."""
    met = table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left")
    return met.groupBy(F.coalesce("toxic", F.lit(-1)).cast("int").alias("mark")).agg(F.count("*").alias("n"), F.count("quality").alias("known"), F.countDistinct("quality").alias("kinds"))


@query("SELECT l_orderkey FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_totalprice > 300000) AND NOT EXISTS (SELECT 1 FROM part WHERE p_partkey = l_partkey AND p_size > 25)")
def op_semi_anti(s, d):
    rich, big = table(s, d, "orders").where("o_totalprice > 300000"), table(s, d, "part").where("p_size > 25")
    df = table(s, d, "lineitem")
    return df.join(rich, df.l_orderkey == rich.o_orderkey, "left_semi").join(big, df.l_partkey == big.p_partkey, "left_anti").select("l_orderkey")
