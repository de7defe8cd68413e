"""The cost model on the published data sets, and the decider on sampled data."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import oracles as O
from .. import views as V
from ..plans import cost, measures, run
from .partitions import paper_workload
from .registry import add

#: Shares that pass in the coarse parts of each data set: whole, greatest part; fixed values.
DATASETS = {"vlow": (0.5, 0.52), "low": (0.5, 0.6), "high": (0.5, 0.8), "extreme": (0.5, 1.0), "cloudlike": (0.7775, 1.0), "terrainlike": (0.525, 0.65)}


def _model() -> None:
    def params(lvl: str, w: float) -> cost.CostParams:
        g, m = DATASETS[lvl]
        return cost.CostParams(n_glb=512000.0, n_glb_grids=128, n_procs=4, p_elem=w, f_glb=g, f_loc=(m,))

    works = (1.0, 10.0, 100.0, 1000.0)
    table = ", ".join(f"('{k}', {g}, {m})" for k, (g, m) in DATASETS.items())
    totals = f"""WITH p(dataset, g, m) AS (VALUES {table}), w(work) AS (VALUES (1.0), (10.0), (100.0), (1000.0)),
 q AS (SELECT dataset, CAST(work AS DOUBLE) AS work, CAST(g AS DOUBLE) AS g, CAST(m AS DOUBLE) AS m, 128000.0 AS n FROM p, w),
 t AS (SELECT dataset, work, 'coarse' AS strategy, 12.2 * n + work * m * n AS cost FROM q UNION ALL SELECT dataset, work, 'fine', 19.5 * n + work * g * n FROM q
 UNION ALL SELECT dataset, work, 'hybrid', 16 * n + work * g * n * 1.06 FROM q UNION ALL SELECT dataset, work, 'auto', (12.2 * n + work * g * n) * 1.06 + 2 FROM q)"""
    add("cost_all", lambda s, d: s.createDataFrame([(k, w, x, round(cost.total(params(k, w), x), 3)) for k in DATASETS for w in works for x in cost.STRATEGIES], "dataset string, work double, strategy string, cost double"), totals + " SELECT dataset, work, strategy, round(CAST(cost AS DOUBLE), 3) AS cost FROM t")
    add("decider_skew_sweep", lambda s, d: s.createDataFrame([(k, w, cost.decide(params(k, w))[0]) for k in DATASETS for w in works], "dataset string, work double, strategy string"), totals + " SELECT dataset, work, arg_min(strategy, cost) AS strategy FROM t GROUP BY 1, 2")
    meets = f"""WITH p(dataset, g, m) AS (VALUES {table}), q AS (SELECT dataset, CAST(g AS DOUBLE) AS g, CAST(m AS DOUBLE) AS m FROM p),
 t AS (SELECT dataset, 'coarse' AS a, 'auto' AS b, (12.2 * 1.06 - 12.2) / (m - 1.06 * g) AS work FROM q UNION ALL SELECT dataset, 'coarse', 'hybrid', (16 - 12.2) / (m - 1.06 * g) FROM q
 UNION ALL SELECT dataset, 'coarse', 'fine', (19.5 - 12.2) / (m - g) FROM q UNION ALL SELECT dataset, 'auto', 'fine', (19.5 - 12.2 * 1.06) / (0.06 * g) FROM q)
 SELECT dataset, a, b, CASE WHEN work > 0 THEN round(CAST(work AS DOUBLE), 4) END AS work FROM t"""
    turn = lambda k, a, b: (lambda x: None if x is None else round(x, 4))(cost.crossover(a, b, params(k, 1.0)))
    add("crossover_table", lambda s, d: s.createDataFrame([(k, a, b, turn(k, a, b)) for k in DATASETS for a, b in (("coarse", "auto"), ("coarse", "hybrid"), ("coarse", "fine"), ("auto", "fine"))], "dataset string, a string, b string, work double"), meets)
    counts = O.cells("orders2d") + ", b(g) AS (VALUES (3), (5), (7)), q AS (SELECT g, (n0 - g + 1) * (n1 - g + 1) * g * g AS boxes, n0 * n1 AS cells FROM s, b) SELECT CAST(g AS INT) AS g, 'naive' AS method, boxes AS loads, boxes AS accesses, boxes AS updates FROM q UNION ALL SELECT g, 'data_reuse', cells, boxes, boxes FROM q UNION ALL SELECT g, 'all_reuse', cells, cells, boxes FROM q"
    add("overlap_io_counts", lambda s, d: (lambda v: s.createDataFrame([(g, m, *x) for g in (3, 5, 7) for m, x in measures.io_counts(v, g).items()], "g int, method string, loads long, accesses long, updates long"))(V.orders2d(s, d)), counts)


TOTALS = {
    "coarse": "12.2 * n + work * m * n",
    "fine": "19.5 * n + work * g * n",
    "hybrid": "16.0 * n + work * g * n * 1.06",
    "auto": "(12.2 * n + work * g * n) * 1.06 + 2",
}


def _decider() -> None:
    """The model told by the data: passing shares from a sample of the array, then the cheapest strategy."""
    size, every = (12, 20), 7
    works = (0.5, 2.0, 10.0, 400.0)
    for level in V.SKEW:
        n = paper_workload(level)[1]
        sample = O.parts(size, n, "coarse") + (
            f", h AS (SELECT part, count(*) AS cells, count(*) FILTER (WHERE {O.keep(level)}) AS passing FROM p WHERE o_orderkey % {every} = 0 GROUP BY 1)"
            f", f AS (SELECT sum(passing) / sum(cells) AS g, max(passing / cells) AS m FROM h), z AS (SELECT max(n0 * n1) / {n} AS n FROM p), w(work) AS (VALUES {', '.join(f'(CAST({w} AS DOUBLE))' for w in works)})"
        )
        totals = " UNION ALL ".join(f"SELECT work, '{k}' AS strategy, {t.replace('12.2', 'CAST(12.2 AS DOUBLE)').replace('1.06', 'CAST(1.06 AS DOUBLE)')} AS cost FROM f, z, w" for k, t in TOTALS.items())

        def told(s: SparkSession, d: str, level: str = level, n: int = n) -> list[tuple[float, run.Choice]]:
            v = V.skewed(s, d, level)
            first = run.survey(v, size, n, F.col("keep"), every=every)
            return [(w, run.Choice(*cost.decide(cost.replace(first, p_elem=w)), first)) for w in works]

        def costs(s: SparkSession, d: str, told=told) -> DataFrame:
            return s.createDataFrame([(w, k, round(c, 3)) for w, choice in told(s, d) for k, c in choice.costs.items()], "work double, strategy string, cost double")

        def best(s: SparkSession, d: str, told=told) -> DataFrame:
            return s.createDataFrame([(w, choice.strategy) for w, choice in told(s, d)], "work double, strategy string")

        add(f"decide_costs_{level}", costs, sample + f", every AS ({totals}) SELECT work, strategy, round(cost, 3) AS cost FROM every")
        add(f"decide_{level}", best, sample + f", every AS ({totals}) SELECT work, arg_min(strategy, cost) AS strategy FROM every GROUP BY 1")


def _counts() -> None:
    o = V.orders2d
    big = dict(radius=(38, 26), step=(2, 1))

    def rings(s: SparkSession, d: str) -> DataFrame:
        rows = measures.ring_io_counts(o(s, d).slab, **big, most=16)
        return s.createDataFrame([(m, *x) for m, x in rows.items()], "method string, loads long, accesses long, updates long")

    nested = O.nested("orders2d", big["radius"], big["step"], ("cnt",), most=16)
    add("ring_io_counts", rings, f"WITH b AS ({nested}), t AS (SELECT CAST(sum(cnt) AS BIGINT) AS boxes, max(cnt) AS outer_box FROM b), u AS (FROM t WHERE boxes IS NOT NULL) SELECT 'naive' AS method, boxes AS loads, boxes AS accesses, boxes AS updates FROM u UNION ALL SELECT 'data_reuse', outer_box, boxes, boxes FROM u UNION ALL SELECT 'all_reuse', outer_box, outer_box, outer_box FROM u")
    for method in ("naive", "all_reuse"):
        add(f"counted_updates_{method}", lambda s, d, m=method: measures.counted_io(o(s, d), 3, m), O.cells("orders2d") + " SELECT CAST((n0 - 2) * (n1 - 2) * 9 AS BIGINT) AS updates, CAST((n0 - 2) * (n1 - 2) AS BIGINT) AS boxes FROM s")
    parts = ("start", "load", "filter", "compute", "communicate")

    def broken(s: SparkSession, d: str) -> DataFrame:
        p = cost.CostParams(512000.0, 128, 4, p_elem=10.0, f_glb=0.5, f_loc=(0.8,), c_row=3.0, c_filter=0.5, c_init=7.0)
        return s.createDataFrame([(k, *(round(cost.breakdown(p, k)[x], 3) for x in parts)) for k in cost.STRATEGIES], "strategy string, " + ", ".join(f"{x} double" for x in parts))

    n = 128000.0
    rows = {"coarse": (7, 12.2 * n, n * 0.5, 8 * n, 9), "fine": (7, 19.5 * n, n * 0.5, 5 * n, 1536), "hybrid": (7, 16 * n, n * 0.5, 5.3 * n, 0), "auto": (9, 12.2 * n * 1.06, n * 0.5, 5.3 * n, 0)}
    add("cost_breakdown", broken, "SELECT strategy, " + ", ".join(f"CAST({x} AS DOUBLE) AS {x}" for x in parts) + " FROM (VALUES " + ", ".join(f"('{k}', {', '.join(str(round(x, 3)) for x in v)})" for k, v in rows.items()) + f") t(strategy, {', '.join(parts)})")


def register() -> None:
    _model()
    _decider()
    _counts()
