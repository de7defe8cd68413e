"""SQL for DuckDB that computes what the operators compute, by other means where there are any."""

from __future__ import annotations

from collections.abc import Sequence

C = "CAST(round({0} * 100) AS BIGINT)"
DAY = "date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE))"
HOUR = "date_diff('hour', TIMESTAMP '2024-01-01', date_trunc('hour', ts))"
#: The cells of each view.
CELLS = {
    "orders2d": f"SELECT o_orderkey // 100 AS x, o_orderkey % 100 AS y, o_totalprice AS v, {C.format('o_totalprice')} AS c, o_orderkey FROM orders",
    "orders3d": f"SELECT o_orderkey // 1000 AS x, (o_orderkey // 20) % 50 AS y, o_orderkey % 20 AS z, {C.format('o_totalprice')} AS c FROM orders",
    "embed2d": "SELECT vec_id AS x, CAST(unnest(range(len(embedding))) AS BIGINT) AS y, CAST(floor(CAST(unnest(embedding) AS DOUBLE) * 1000000) AS BIGINT) AS c FROM embeddings",
    "part1d": f"SELECT p_partkey AS x, {C.format('p_retailprice')} AS c FROM part",
    "cust1d": f"SELECT c_custkey AS x, {C.format('c_acctbal')} AS c FROM customer",
    "docs1d_masked": "SELECT d.doc_id AS x, CASE WHEN quality IS NOT NULL THEN n_chars END AS c FROM documents d LEFT JOIN labels l USING (doc_id)",
    "pages1d": "SELECT page_id AS x, CAST(length(html) AS BIGINT) AS c FROM pages",
    "ship2d": f"SELECT CAST({DAY} AS BIGINT) AS x, l_suppkey AS y, count(*) AS n, CAST(sum({C.format('l_extendedprice')}) AS BIGINT) AS c FROM lineitem GROUP BY 1, 2",
    "lines2d": f"SELECT l_orderkey AS x, CAST(l_linenumber AS BIGINT) AS y, count(*) AS n, CAST(sum({C.format('l_extendedprice')}) AS BIGINT) AS c FROM lineitem GROUP BY 1, 2",
    "ev2d": f"SELECT CAST({HOUR} AS BIGINT) AS x, user_id AS y, count(*) AS n, CAST(sum({C.format('value')}) AS BIGINT) AS c FROM events GROUP BY 1, 2",
    "ev1d": f"SELECT CAST({HOUR} AS BIGINT) AS x, count(*) AS n, CAST(sum({C.format('value')}) AS BIGINT) AS c FROM events GROUP BY 1",
    "conv2d": "SELECT CAST(conv_id AS BIGINT) AS x, CAST(turn AS BIGINT) AS y, CAST(length(text) AS BIGINT) AS c FROM conversations",
}
AXES = "xyz"
RANK = {k: 3 if k.endswith("3d") else 2 if k.endswith("2d") else 1 for k in CELLS} | {"docs1d_masked": 1}
AGGS = {
    "cnt": "count(c)", "total": "CAST(sum(c) AS BIGINT)", "mean": "CAST(sum(c) AS BIGINT) / nullif(count(c), 0)", "low": "min(c)", "high": "max(c)",
    "med": "median(c)", "distinct_values": "count(DISTINCT c)",
}
FIVE = ("cnt", "total", "mean", "low", "high")
SIMPLE = ("cnt", "total")


def agg(names: Sequence[str]) -> str:
    return ", ".join(f"{AGGS[n]} AS {n}" for n in names)


def cells(view: str, head: float = 1.0, extra: str = "") -> str:
    """CTEs `cells` and `s` (lo0, n0, ...) of a view; head: only the first part of its rows."""
    dims = AXES[: RANK[view]]
    bounds = ", ".join(f"min({d}) AS lo{k}, max({d}) - min({d}) + 1 AS n{k}" for k, d in enumerate(dims))
    if head == 1.0:
        return f"WITH cells AS ({CELLS[view]}), s AS (SELECT {bounds} FROM cells){extra}"
    return f"WITH every AS ({CELLS[view]}), cells AS (SELECT * FROM every WHERE x - (SELECT min(x) FROM every) < greatest(1, CAST(floor((SELECT max(x) - min(x) + 1 FROM every) * {head}) AS BIGINT))), s AS (SELECT {bounds} FROM cells){extra}"


def grid(view: str, size: Sequence[int], names: Sequence[str] = FIVE, where: str = "true", head: float = 1.0, bounds: bool = False, edge: str = "clip", having: str = "") -> str:
    keys = ", ".join(f"({d} - lo{k}) // {g} AS g{k}" for k, (d, g) in enumerate(zip(AXES, size, strict=False)))
    inner = f"{cells(view, head)} SELECT {keys}, {agg(names)} FROM cells, s WHERE {where} GROUP BY ALL{having}"
    if not bounds and edge == "clip":
        return inner
    more = ", ".join(f"g{k} * {g} + lo{k} AS lo{k}, least(lo{k} + n{k} - 1, g{k} * {g} + lo{k} + {g - 1}) AS hi{k}" for k, g in enumerate(size))
    full = " AND ".join(f"least(n{k}, (g{k} + 1) * {g}) - g{k} * {g} = {g}" for k, g in enumerate(size)) if edge == "drop" else "true"
    ks = ", ".join(f"g{k}" for k in range(len(size)))
    group = f"{cells(view, head)}, b AS (SELECT {keys}, {agg(names)} FROM cells, s WHERE {where} GROUP BY ALL)"
    return f"{group} SELECT {ks}, {', '.join(names)}, {more} FROM b, s WHERE {full}"


def slide(view: str, size: Sequence[int], names: Sequence[str] = FIVE, stride: Sequence[int] | int = 1, edge: str = "valid", head: float = 1.0) -> str:
    stride = (stride,) * len(size) if isinstance(stride, int) else stride
    anchors = ", ".join(f"{d} - i{k} AS a{k}" for k, d in zip(range(len(size)), AXES, strict=False))
    offsets = ", ".join(f"range({g}) t{k}(i{k})" for k, g in enumerate(size))
    ok = " AND ".join(f"{d} - i{k} >= lo{k} AND {d} - i{k} <= lo{k} + n{k} - {g if edge == 'valid' else 1} AND ({d} - i{k} - lo{k}) % {t} = 0" for k, (d, g, t) in enumerate(zip(AXES, size, stride, strict=False)))
    return f"{cells(view, head)} SELECT {anchors}, {agg(names)} FROM cells, s, {offsets} WHERE {ok} GROUP BY ALL"


def _levels(view: str, radius: Sequence[int], step: Sequence[int], metric: str, most: int | None, head: float = 1.0) -> str:
    dims = AXES[: RANK[view]]
    far = [f"abs(2 * {d} - (2 * lo{k} + n{k} - 1))" for k, d in enumerate(dims)]
    room = [f"CASE WHEN n{k} + n{k} % 2 >= {2 * r} THEN (n{k} + n{k} % 2 - {2 * r}) // {2 * t} ELSE -1 END" for k, (r, t) in enumerate(zip(radius, step, strict=True))]
    top = f"least({', '.join(room + ([str(most - 1)] if most else []))}, 1000000)"
    if metric == "box":
        level = "greatest(" + ", ".join(f"CASE WHEN {f} < {2 * r} THEN 0 ELSE ({f} - {2 * r}) // {2 * t} + 1 END" for f, r, t in zip(far, radius, step, strict=True)) + ", 0)"
        return f"{cells(view, head)}, lev AS (SELECT cells.*, {level} AS level, {top} AS top FROM cells, s)"
    total = " + ".join(f"{f} * {f}" for f in far)
    r, t = radius[0], step[0]
    return f"{cells(view, head)}, pre AS (SELECT cells.*, {total} AS far, {top} AS top FROM cells, s), lev AS (SELECT pre.*, (SELECT min(l) FROM range(0, 2000) q(l) WHERE far < 4 * ({r} + l * {t}) * ({r} + l * {t})) AS level FROM pre)"


def circular(view: str, radius: Sequence[int], step: Sequence[int], names: Sequence[str] = FIVE, metric: str = "box", core: bool = True, most: int | None = None, boundary: str = "stop") -> str:
    pick = "level" if boundary == "stop" else "least(level, top + 1)"
    keep = "level <= top" if boundary == "stop" else "true"
    return f"{_levels(view, radius, step, metric, most)} SELECT CAST({pick} AS BIGINT) AS level, {agg(names)} FROM lev WHERE {keep} {'' if core else 'AND level > 0'} GROUP BY 1"


def nested(view: str, radius: Sequence[int], step: Sequence[int], names: Sequence[str] = FIVE, most: int | None = None) -> str:
    return f"{_levels(view, radius, step, 'box', most)}, b AS (SELECT unnest(range(0, (SELECT max(top) + 1 FROM lev))) AS level) SELECT CAST(b.level AS BIGINT) AS level, {agg(names)} FROM b LEFT JOIN lev ON lev.level <= b.level GROUP BY 1"


def ring_bounds(levels: str, radius: Sequence[int], step: Sequence[int], view: str = "orders2d") -> str:
    """Adds the bounds of each level's box: the first and last place whose doubled distance from the middle is short enough."""
    at = ", ".join(
        f"(SELECT min(i) FROM range(lo{k}, lo{k} + n{k}) q(i) WHERE abs(2 * i - (2 * lo{k} + n{k} - 1)) < 2 * ({r} + level * {t})) AS lo{k}, (SELECT max(i) FROM range(lo{k}, lo{k} + n{k}) q(i) WHERE abs(2 * i - (2 * lo{k} + n{k} - 1)) < 2 * ({r} + level * {t})) AS hi{k}"
        for k, (r, t) in enumerate(zip(radius, step, strict=True))
    )
    sides = ", ".join(f"min({d}) AS lo{k}, max({d}) - min({d}) + 1 AS n{k}" for k, d in enumerate(AXES[: RANK[view]]))
    return f"SELECT l.*, {at} FROM ({levels}) l, (SELECT {sides} FROM ({CELLS[view]})) b"


def parts(size: Sequence[int], n: int, strategy: str, leftover: str = "coarse", view: str = "orders2d", extra: str = "") -> str:
    """CTE `p`: the cells of a 2-D view with g0, g1, g_ord and part."""
    gx, gy = size
    even = lambda o, m: f"CASE WHEN ty > 1 THEN (({o} * wy + jy) * {n}) // ({m} * wy) ELSE (({o} * wx + jx) * {n}) // ({m} * wx) END"
    fine = f"CASE WHEN wx >= {n} THEN (jx * {n}) // wx ELSE ((jx * wy + jy) * {n}) // (wx * wy) END"
    whole = f"({n} * (tx * ty // {n}))"
    part = {
        "coarse": even("g_ord", "(tx * ty)"), "rows": f"((x - lo0) * {n}) // n0", "fine": fine,
        "hybrid": f"CASE WHEN g_ord < {whole} THEN g_ord % {n} ELSE {fine if leftover == 'fine' else even(f'(g_ord - {whole})', f'greatest(1, tx * ty - {whole})')} END",
    }[strategy]
    return f"""{cells(view, extra=extra)}, t AS (SELECT cells.*, s.*, (x - lo0) // {gx} AS g0, (y - lo1) // {gy} AS g1, (n0 + {gx - 1}) // {gx} AS tx, (n1 + {gy - 1}) // {gy} AS ty,
 (x - lo0) % {gx} AS jx, (y - lo1) % {gy} AS jy, least({gx}, n0 - (x - lo0) // {gx} * {gx}) AS wx, least({gy}, n1 - (y - lo1) // {gy} * {gy}) AS wy FROM cells, s),
 u AS (SELECT *, g0 * ty + g1 AS g_ord FROM t), p AS (SELECT *, CAST({part} AS BIGINT) AS part FROM u)"""


def sampled(size: Sequence[int], n: int, level: str, every: int = 7, strategy: str = "fine", work: float = 1.0) -> str:
    """CTEs `p`, `q` (sampled and passing cells of each tile) and `w` (cost_milli of every tile)."""
    return (
        parts(size, n, strategy)
        + f", q AS (SELECT g_ord, count(*) AS n_samp, count(*) FILTER (WHERE {keep(level)}) AS n_pass FROM p WHERE o_orderkey % {every} = 0 GROUP BY 1)"
        + ", m AS (SELECT max(tx * ty) AS m, max(n0 * n1) AS cells FROM p), z AS (SELECT sum(n_pass) / sum(n_samp) AS f FROM q)"
        + f", w AS (SELECT r.g_ord, CAST(round((coalesce(n_pass / n_samp, f, 1.0) * {work} + 12.2) * (cells / m) * 1000) AS BIGINT) AS cost_milli"
        + " FROM (SELECT unnest(range((SELECT m FROM m))) AS g_ord) r LEFT JOIN q USING (g_ord), z, m)"
    )


def auto_parts(size: Sequence[int], n: int, level: str, every: int = 7, work: float = 1.0) -> str:
    """CTE `pa`: the cells with the part of the optimal split of sampled costs (of equally good cuts the first)."""
    out = sampled(size, n, level, every, work=work) + ", ps AS (SELECT g_ord + 1 AS e, sum(cost_milli) OVER (ORDER BY g_ord) AS s FROM w UNION ALL SELECT 0, 0)"
    out += ", d1 AS (SELECT e, s AS val, 0 AS k FROM ps WHERE e > 0)"
    for i in range(2, n + 1):
        out += f", d{i} AS (SELECT e, val, k FROM (SELECT b.e, greatest(d.val, b.s - a.s) AS val, a.e AS k, row_number() OVER (PARTITION BY b.e ORDER BY greatest(d.val, b.s - a.s), a.e) AS rn FROM ps a JOIN d{i - 1} d ON a.e = d.e JOIN ps b ON a.e < b.e) WHERE rn = 1)"
    out += ", cut AS (SELECT " + f"d{n}.k AS s{n - 1}"
    joins = f" FROM m JOIN d{n} ON d{n}.e = m.m"
    for i in range(n - 1, 1, -1):
        out += f", d{i}.k AS s{i - 1}"
        joins += f" JOIN d{i} ON d{i}.e = d{i + 1}.k"
    part = " + ".join(f"CASE WHEN g_ord >= s{i} THEN 1 ELSE 0 END" for i in range(1, n))
    return out + joins + f"), pa AS (SELECT p.* REPLACE (CAST({part} AS BIGINT) AS part) FROM p, cut)"


def trimmed(view: str, size: Sequence[int], share: float = 0.1) -> str:
    """The mean of each box without its least and greatest values."""
    keys = ", ".join(f"({d} - lo{k}) // {g} AS g{k}" for k, (d, g) in enumerate(zip(AXES, size, strict=False)))
    ks = ", ".join(f"g{k}" for k in range(len(size)))
    ranked = f"r AS (SELECT *, row_number() OVER (PARTITION BY {ks} ORDER BY c) - 1 AS i, count(*) OVER (PARTITION BY {ks}) AS n FROM (SELECT {keys}, c FROM cells, s))"
    edge = f"CAST(floor(n * CAST({share} AS DOUBLE)) AS BIGINT)"
    return f"{cells(view)}, {ranked} SELECT {ks}, CAST(sum(c) AS DOUBLE) / count(*) AS trimmed FROM r WHERE i >= {edge} AND i < n - {edge} GROUP BY ALL"


def keep(level: str) -> str:
    """The predicate of a skewed view, over cells and s."""
    from .views import SKEW

    of, shares = SKEW[level]
    cases = " ".join(f"WHEN {k} THEN {v}" for k, v in enumerate(shares))
    return f"(o_orderkey * 19) % {of} < CASE ((x - lo0) * {len(shares)}) // n0 {cases} END"


def kmeans(view: str, size: Sequence[int], k: int, iterations: int, where: str = "true") -> str:
    """Every iteration written out."""
    keys = ", ".join(f"({d} - lo{i}) // {g} AS g{i}" for i, (d, g) in enumerate(zip(AXES, size, strict=False)))
    ks = ", ".join(f"g{i}" for i in range(len(size)))
    bs = ", ".join(f"b.g{i}" for i in range(len(size)))
    ds = ", ".join(f"k.g{i}" for i in range(len(size)))
    out = f"{cells(view)}, b AS MATERIALIZED (SELECT row_number() OVER () AS rid, {keys}, c FROM cells, s WHERE c IS NOT NULL AND {where})"
    out += f", k0 AS MATERIALIZED (SELECT {ks}, j, CAST(min(c) AS DOUBLE) + CAST(max(c) - min(c) AS DOUBLE) / {2 * k} * (2 * j + 1) AS centroid, 0 AS n FROM b, range({k}) r(j) GROUP BY {ks}, j)"
    for i in range(iterations):
        out += f", d{i} AS (SELECT {bs}, any_value(b.c) AS c, min(struct_pack(d := (c - centroid) * (c - centroid), j := j)).j AS j FROM b JOIN k{i} USING ({ks}) GROUP BY rid, {bs})"
        out += f", m{i} AS (SELECT {ks}, j, CAST(sum(c) AS BIGINT) AS t, count(*) AS n FROM d{i} GROUP BY ALL)"
        out += f", k{i + 1} AS MATERIALIZED (SELECT {ds}, k.j, CASE WHEN m.n > 0 THEN m.t / m.n ELSE k.centroid END AS centroid, coalesce(m.n, 0) AS n FROM k{i} k LEFT JOIN m{i} m USING ({ks}, j))"
    return f"{out} SELECT {ks}, j AS cluster, centroid, CAST(n AS BIGINT) AS n FROM k{iterations}"
