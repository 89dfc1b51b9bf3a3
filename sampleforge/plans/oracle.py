"""SQL for DuckDB that computes what the Spark operators compute, written from the definitions as chains of named steps."""

from __future__ import annotations

from sampleforge.functions.columns import row_hash
from sampleforge.operators.lifting import LiftParams
from sampleforge.plans.workload import Workload


class Steps:
    """Named steps of one WITH clause."""

    def __init__(self, **first: str):
        self.own: dict[str, str] = dict(first)

    def add(self, **more: str) -> Steps:
        out = Steps(**self.own)
        out.own |= more
        return out

    def select(self, text: str) -> str:
        return "WITH RECURSIVE " + ",\n".join(f"{k} AS ({v})" for k, v in self.own.items()) + f"\n{text}"


def base(workload: Workload) -> str:
    joins = workload.joins()
    return "SELECT * FROM lineitem" + "".join(f" LEFT JOIN {j.dim} ON {j.fact_key} = {j.dim_key}" for j in joins)


def _cond(q) -> str:
    return f"({q.where})" + "".join(f" AND {j.dim_key} IS NOT NULL" for j in q.joins)


def tagged(workload: Workload, source: str | None = None, seed: int = 42, relation: str = "lineitem") -> Steps:
    parts = ", ".join(f"CASE WHEN {_cond(q)} THEN {q.element('duckdb')} END" for q in workload.queries)
    return Steps(base=source or base(workload)).add(tagged=f"SELECT *, concat_ws(',', {parts}) AS tag, {row_hash(relation, seed, 'duckdb')} AS row_hash FROM base")


REGION = "CASE WHEN length(tag) > 200 THEN md5(tag) ELSE tag END"


def regions(workload: Workload, **how) -> Steps:
    sums = "".join(f", sum({x})::BIGINT AS y_{m}, sum(({x})::DOUBLE * ({x})) AS yy_{m}, min({x}) AS lo_{m}, max({x}) AS hi_{m}" for m, x in workload.measures.items())
    own = tagged(workload, **how).add(regions=f"SELECT {REGION} AS region_id, min(tag) AS tag, count(*) AS n{sums} FROM tagged GROUP BY 1")
    return own.add(elem="SELECT *, substr(e, 1, 4)::INT AS qid FROM (SELECT * EXCLUDE tag, unnest(string_split(tag, ',')) AS e FROM regions WHERE tag <> '')")


def weights(steps: Steps, terms: dict[int, float], name: str = "wt") -> Steps:
    values = ", ".join(f"({q}, {w!r}::DOUBLE)" for q, w in terms.items()) or "(-1, 0.0::DOUBLE)"
    return steps.add(**{f"{name}q": f"SELECT * FROM (VALUES {values}) AS t(qid, w)", name: f"SELECT e, qid, w / count(*) OVER (PARTITION BY qid) AS w FROM (SELECT DISTINCT e, qid FROM elem) JOIN {name}q USING (qid)"})


def alpha(workload: Workload, params: LiftParams, steps: Steps | None = None, **how) -> Steps:
    """Coefficients by the printed sums: every term against every region, inside or outside, without any shortcut."""
    own = steps or regions(workload, **how)
    p, parts = params.regularised(), []
    for i, m in enumerate(workload.used_measures()):
        v = "n" if m is None else f"y_{m}"
        own = weights(own, workload.terms(m), f"w{i}")
        own = own.add(**{
            f"p{i}": f"SELECT t.e, t.qid, t.w, r.region_id, r.{v}::DOUBLE AS v, CASE WHEN x.e IS NULL THEN {p.gamma!r}::DOUBLE ELSE {p.delta!r}::DOUBLE END AS p FROM w{i} t CROSS JOIN regions r LEFT JOIN (SELECT DISTINCT e, region_id FROM elem) x ON x.e = t.e AND x.region_id = r.region_id",
            f"d{i}": f"SELECT e, sum(p * v) AS d FROM p{i} GROUP BY e",
            f"a{i}": f"SELECT region_id, sum(w * v ** 2 * p * (1 - p) / d ** 2) AS a FROM p{i} JOIN d{i} USING (e) GROUP BY region_id",
        })
        parts.append(f"SELECT * FROM a{i}")
    return own.add(alpha=f"SELECT region_id, any_value(n) AS n, sum(a) AS alpha FROM ({' UNION ALL '.join(parts)}) JOIN regions USING (region_id) GROUP BY region_id")


def banded(workload: Workload, measure: str, h: int = 6, bins: int = 64, cut_if: float | None = None) -> Steps:
    """`regions` and `elem` for strata of a region and a band of root frequency; `banded` has each row's stratum."""
    from sampleforge.operators.strata import bin_of

    x = workload.measures[measure]
    spread = f"sqrt(greatest(0, yy_{measure} / n - (y_{measure}::DOUBLE / n) ** 2)) / abs(y_{measure}::DOUBLE / n)"
    whole = f"CASE WHEN coalesce({spread}, 0) >= {cut_if!r} THEN band ELSE 0 END" if cut_if else "band"
    own = regions(workload).add(
        binned=f"SELECT t.*, r.region_id AS base_id, {bin_of(f'({x})', f'lo_{measure}', f'hi_{measure}', bins)} AS bin, {spread} AS cv FROM (SELECT *, {REGION} AS rid FROM tagged) t JOIN regions r ON r.region_id = rid",
        hist="SELECT base_id, bin, count(*) AS f FROM binned GROUP BY 1, 2",
        cuts=f"SELECT base_id, bin, least({h - 1}, floor(round({h} * (sum(sqrt(f)) OVER (PARTITION BY base_id ORDER BY bin) - sqrt(f) / 2) / sum(sqrt(f)) OVER (PARTITION BY base_id), 9)))::INT AS band FROM hist",
    )
    if cut_if:
        whole = f"CASE WHEN coalesce(cv, 0) >= {cut_if!r} THEN band ELSE 0 END"
    sums = "".join(f", sum({e})::BIGINT AS y_{m}, sum(({e})::DOUBLE * ({e})) AS yy_{m}" for m, e in workload.measures.items())
    own = own.add(rows=f"SELECT * EXCLUDE (base_id, bin, band), base_id || '#' || ({whole}) AS stratum FROM binned JOIN cuts USING (base_id, bin)")
    parts = dict(own.own)
    parts["regions_whole"], parts["elem_whole"] = parts.pop("regions"), parts.pop("elem")
    renamed = Steps(**{k: _whole(v) for k, v in parts.items()})
    order = ["base", "tagged", "regions_whole", "binned", "hist", "cuts", "rows"]
    renamed = Steps(**{k: renamed.own[k] for k in order})
    return renamed.add(
        regions=f"SELECT stratum AS region_id, min(tag) AS tag, count(*) AS n{sums} FROM rows GROUP BY 1",
        elem="SELECT *, substr(e, 1, 4)::INT AS qid FROM (SELECT * EXCLUDE tag, unnest(string_split(tag, ',')) AS e FROM regions WHERE tag <> '')",
    )


def _whole(sql: str) -> str:
    return sql.replace("JOIN regions r", "JOIN regions_whole r")


def allocation(steps: Steps, k: str, source: str = "alpha", pre: str = "", min_one: bool = True, name: str = "alloc") -> Steps:
    """raw (capped fractions) and alloc (whole numbers): floors, then single rows given or taken by their worth."""
    least = 1 if min_one else 0
    return steps.add(**{
        f"{pre}st": f"SELECT region_id, n, alpha, sqrt(alpha) AS s FROM {source}",
        f"{pre}lim": f"""SELECT 0 AS i, {k} / (SELECT sum(s) FROM {pre}st) AS lim UNION ALL
          SELECT i + 1, ({k} - coalesce((SELECT sum(n) FROM {pre}st WHERE s > 0 AND n <= s * lim), 0)) / (SELECT sum(s) FROM {pre}st WHERE n > s * lim) FROM {pre}lim WHERE i < 12""",
        f"{pre}raw": f"SELECT region_id, n, alpha, least(n::DOUBLE, s * (SELECT lim FROM {pre}lim ORDER BY i DESC LIMIT 1)) AS k_raw FROM {pre}st",
        f"{pre}k0": f"SELECT *, least(n, greatest(floor(round(k_raw, 9))::BIGINT, {least})) AS k FROM {pre}raw",
        f"{pre}gap": f"SELECT (least({k}, sum(n)) - sum(k))::BIGINT AS gap FROM {pre}k0",
        f"{pre}give": f"SELECT region_id, u, CASE WHEN u > 1 THEN alpha / (u * (u - 1)) WHEN alpha > 0 THEN 1e308 ELSE 0 END AS worth FROM (SELECT region_id, alpha, unnest(range(k + 1, least(n, k + greatest(gap, 0)) + 1)) AS u FROM {pre}k0, {pre}gap)",
        f"{pre}take": f"SELECT region_id, u, CASE WHEN u > 1 THEN alpha / (u * (u - 1)) ELSE 1e308 END AS worth FROM (SELECT region_id, alpha, unnest(range({least} + 1, k + 1)) AS u FROM {pre}k0)",
        f"{pre}given": f"SELECT region_id, count(*) AS m FROM (SELECT region_id FROM {pre}give ORDER BY worth DESC, region_id, u LIMIT (SELECT greatest(gap, 0) FROM {pre}gap)) GROUP BY 1",
        f"{pre}taken": f"SELECT region_id, count(*) AS m FROM (SELECT region_id FROM {pre}take ORDER BY worth, region_id, u DESC LIMIT (SELECT greatest(-gap, 0) FROM {pre}gap)) GROUP BY 1",
        name: f"SELECT region_id, n, alpha, k_raw, (k + coalesce(g.m, 0) - coalesce(t.m, 0))::BIGINT AS k FROM {pre}k0 LEFT JOIN {pre}given g USING (region_id) LEFT JOIN {pre}taken t USING (region_id)",
    })


def ranks(steps: Steps, source: str = "alpha") -> Steps:
    """`keys`: the regions' places in the order of tags; `cum`: running shares of root coefficients in that order."""
    return steps.add(
        ranks="SELECT e, row_number() OVER (ORDER BY sum(n), e) AS rank FROM elem GROUP BY e",
        keys="SELECT region_id, string_agg(lpad(rank::VARCHAR, 6, '0'), ',' ORDER BY rank) AS sort_key FROM elem JOIN ranks USING (e) GROUP BY region_id",
        w=f"SELECT region_id, coalesce(sort_key, '~') AS sort_key, round(sqrt(alpha) / (SELECT sum(sqrt(alpha)) FROM {source}) * 1e12)::BIGINT AS w FROM {source} LEFT JOIN keys USING (region_id)",
        cum="SELECT region_id, w, sum(w) OVER (ORDER BY sort_key, region_id) AS cum FROM w",
    )


def tag_order(steps: Steps, k: int) -> Steps:
    return ranks(steps).add(map=f"SELECT region_id, 's' || lpad(floor((cum - w) * {k} / 1000000000000)::BIGINT::VARCHAR, 9, '0') AS stratum FROM cum")


def nearest(steps: Steps, alloc: str) -> Steps:
    """`map`: strata without a row join the sampled one before or after them in the order of tags that shares more elements."""
    return ranks(steps).add(
        seq=f"SELECT a.region_id, a.k, string_split(coalesce(sort_key, '~'), ',') AS els, sum((a.k > 0)::INT) OVER (ORDER BY coalesce(sort_key, '~'), a.region_id) AS pos FROM {alloc} a LEFT JOIN keys USING (region_id)",
        cand="SELECT z.region_id, h.region_id AS host, h.k, h.pos, CASE WHEN list_contains(z.els, '~') THEN 0 ELSE len(list_intersect(z.els, h.els)) END AS shared FROM seq z JOIN seq h ON z.k = 0 AND h.k > 0 AND h.pos IN (z.pos, z.pos + 1)",
        map="SELECT region_id, region_id AS stratum FROM seq WHERE k > 0 UNION ALL SELECT region_id, host FROM (SELECT *, row_number() OVER (PARTITION BY region_id ORDER BY shared DESC, k DESC, pos) AS r FROM cand) WHERE r = 1",
    )


def residual(steps: Steps, alloc: str) -> Steps:
    return steps.add(map=f"SELECT region_id, CASE WHEN k > 0 THEN region_id ELSE (SELECT region_id FROM {alloc} WHERE k > 0 ORDER BY alpha, region_id LIMIT 1) END AS stratum FROM {alloc}")


def merged(steps: Steps, workload: Workload, params: LiftParams) -> Steps:
    """`malpha`: coefficients of merged strata of COUNT workloads; every term against every merged stratum."""
    p = params.regularised()
    own = weights(steps, workload.terms(None), "mw")
    return own.add(
        mp=f"SELECT t.e, t.w, m.stratum, r.n, CASE WHEN x.e IS NULL THEN {p.gamma!r}::DOUBLE ELSE {p.delta!r}::DOUBLE END AS p FROM mw t CROSS JOIN regions r JOIN map m ON m.region_id = r.region_id LEFT JOIN (SELECT DISTINCT e, region_id FROM elem) x ON x.e = t.e AND x.region_id = r.region_id",
        md="SELECT e, sum(p * n) AS d FROM mp GROUP BY e",
        ms="SELECT stratum, e, any_value(w) / any_value(d) ** 2 * greatest(0, sum(n) * sum(p * n) - sum(p * n) ** 2) AS a, sum(n)::BIGINT AS n FROM mp JOIN md USING (e) GROUP BY stratum, e",
        malpha="SELECT stratum AS region_id, any_value(n) AS n, sum(a) AS alpha FROM ms GROUP BY stratum",
    )


def drawn(steps: Steps, alloc: str = "alloc", region: str = REGION, source: str = "tagged") -> Steps:
    return steps.add(
        ranked=f"SELECT *, row_number() OVER (PARTITION BY region_id ORDER BY row_hash) AS rank FROM (SELECT *, {region} AS region_id FROM {source})",
        drawn=f"SELECT r.* EXCLUDE (rank), a.n, a.k, a.n::DOUBLE / a.k AS scale FROM ranked r JOIN {alloc} a USING (region_id) WHERE rank <= a.k",
    )


def answers(steps: Steps, workload: Workload, source: str, size: str, name: str) -> Steps:
    """(qid, e, answer) of every query by its own condition over `source`, each row counted `size` times."""
    parts = []
    for q in workload.queries:
        y = f"sum(({workload.measures.get(q.agg.measure, '0')}) * {size})"
        value = {"count": f"sum({size})", "sum": y, "avg": f"{y} / sum({size})"}[q.agg.fn]
        parts.append(f"SELECT {q.qid} AS qid, {q.element('duckdb')} AS e, ({value})::DOUBLE AS answer FROM {source} WHERE {_cond(q)} GROUP BY 2")
    return steps.add(**{name: " UNION ALL ".join(parts)})


def intervals(steps: Steps, workload: Workload, measure: str, z: float = 1.959964) -> Steps:
    """`ci`: estimates of SUM queries over `drawn` with their standard errors, stratum by stratum."""
    x = workload.measures[measure]
    parts = [f"SELECT {q.qid} AS qid, {q.element('duckdb')} AS e, region_id, n::DOUBLE AS n, k::DOUBLE AS k, sum({x})::DOUBLE AS s, sum(({x})::DOUBLE ** 2) AS ss FROM drawn WHERE {_cond(q)} GROUP BY ALL" for q in workload.queries]
    return steps.add(
        cell=" UNION ALL ".join(parts),
        ci0="SELECT qid, e, sum(n / k * s) AS est, sqrt(sum(CASE WHEN n <= k THEN 0 ELSE n ** 2 * (1 - k / n) * CASE WHEN k > 1 THEN (ss - s ** 2 / k) / (k - 1) ELSE ss * 0.25 END / k END)) AS se FROM cell GROUP BY qid, e",
        ci=f"SELECT qid, e, est, se, est - {z!r} * se AS lo, est + {z!r} * se AS hi FROM ci0",
    )
