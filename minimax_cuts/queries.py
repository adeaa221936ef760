"""Queries over the given tables, one per method, variant, baseline, measure and workload, with their SQL.

The SQL does not use the methods' tricks where it can do without: sizes are
recounted from the definition, and an optimum is found by trying every target of
the range at once.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import udfs
from .operators import assign as A
from .operators import baselines as B
from .operators import index as X
from .operators import measures as M
from .operators import store as S
from .plans import search as P
from .plans.kernel import Arrays, place
from .plans.queryable import QueryableCuts
from .plans.tree import CountTree, solve_tree
from .plans.walk import BlockStore, place_scan, solve_paged, solve_walk, source_of
from .sources import intervals as I
from . import streaming as T
from .sources.tables import Scratch, load, subset

# ---- interval sets


def ev(spark, d):
    return I.versions(load(spark, d, "events"), ["user_id"], "ts", ["event_id"])


def et(spark, d):
    return I.versions(load(spark, d, "events"), ["user_id", "event_type"], "ts", ["event_id"])


def oc(spark, d):
    return I.versions(load(spark, d, "orders"), ["o_custkey"], "o_orderdate", ["o_orderkey"])


def lp(spark, d):
    return I.versions(load(spark, d, "lineitem"), ["l_partkey"], "l_shipdate")


def ls(spark, d):
    return I.versions(load(spark, d, "lineitem"), ["l_suppkey"], "l_shipdate")


def ol(spark, d):
    lines = load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_shipdate")
    return I.spans(lines.join(load(spark, d, "orders").select("o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey")), ["l_orderkey", "l_linenumber"], "o_orderdate", "l_shipdate")


def cv(spark, d):
    return I.versions(load(spark, d, "conversations"), ["conv_id"], "turn")


def vs(spark, d):
    return I.segments(load(spark, d, "embeddings"), "vec_id", "embedding")


def dr(spark, d):
    return I.ranges(load(spark, d, "documents").select("source", "doc_id", "n_chars"), "source", "doc_id", "n_chars")


def pt(spark, d):
    return I.points(load(spark, d, "lineitem"), ["l_orderkey"], "l_shipdate")


def po(spark, d):
    return I.points(load(spark, d, "orders"), ["o_orderkey"], "o_orderdate")


def pe(spark, d):
    return I.points(load(spark, d, "events"), ["event_id"], "ts")


def pn(spark, d):
    return I.points(load(spark, d, "documents"), ["doc_id"], "n_chars")


SETS = {f.__name__: f for f in (ev, et, oc, lp, ls, ol, cv, vs, dr, pt, po, pe, pn)}

_VERSIONS = "SELECT {obj} AS obj, {at} AS s, lead({at}) OVER (PARTITION BY {obj} ORDER BY {order}) AS e FROM {table}"
SET_SQL = {
    "ev": _VERSIONS.format(obj="user_id", at="epoch_us(ts)", order="ts, event_id", table="events"),
    "et": _VERSIONS.format(obj="(user_id || '|' || event_type)", at="epoch_us(ts)", order="ts, event_id", table="events"),
    "oc": _VERSIONS.format(obj="o_custkey", at="epoch_us(o_orderdate)", order="o_orderdate, o_orderkey", table="orders"),
    "lp": _VERSIONS.format(obj="l_partkey", at="epoch_us(l_shipdate)", order="l_shipdate", table="lineitem"),
    "ls": _VERSIONS.format(obj="l_suppkey", at="epoch_us(l_shipdate)", order="l_shipdate", table="lineitem"),
    "ol": "SELECT l_orderkey || '|' || l_linenumber AS obj, least(epoch_us(o_orderdate), epoch_us(l_shipdate)) AS s, greatest(epoch_us(o_orderdate), epoch_us(l_shipdate)) AS e FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "cv": _VERSIONS.format(obj="conv_id", at="turn", order="turn", table="conversations"),
    "vs": "SELECT vec_id AS obj, i AS s, i + 1 AS e FROM embeddings, range(0, 63) r(i)",
    "dr": "SELECT source AS obj, CAST(stop - n_chars AS BIGINT) AS s, CAST(stop AS BIGINT) AS e FROM (SELECT source, n_chars, sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id) AS stop FROM documents)",
    "pt": "SELECT l_orderkey AS obj, epoch_us(l_shipdate) AS s, epoch_us(l_shipdate) AS e FROM lineitem",
    "po": "SELECT o_orderkey AS obj, epoch_us(o_orderdate) AS s, epoch_us(o_orderdate) AS e FROM orders",
    "pe": "SELECT event_id AS obj, epoch_us(ts) AS s, epoch_us(ts) AS e FROM events",
    "pn": "SELECT doc_id AS obj, n_chars AS s, n_chars AS e FROM documents",
}


def index_sql(name: str, extra: str = "") -> str:
    """CTEs ``iv``, ``idx`` and ``total`` of a set; ``extra`` is SQL of rows to use instead of the set's."""
    return f"""
        iv AS ({extra or SET_SQL[name]}),
        ends AS (
            SELECT s AS v, 1 AS st, 0 AS en, 0 AS pt FROM iv WHERE e IS NULL OR e > s
            UNION ALL SELECT e, 0, 1, 0 FROM iv WHERE e > s
            UNION ALL SELECT s, 0, 0, 1 FROM iv WHERE e = s
        ),
        per_value AS (SELECT v, sum(st) AS st, sum(en) AS en, sum(pt) AS pt FROM ends GROUP BY v),
        idx AS (
            SELECT v, CAST(sum(st + pt) OVER w - (st + pt) AS BIGINT) AS started, CAST(st + pt AS BIGINT) AS here, CAST(sum(en) OVER w + sum(pt) OVER w - pt AS BIGINT) AS finished
            FROM per_value WINDOW w AS (ORDER BY v) QUALIFY st + pt > 0
        ),
        total AS (SELECT count(*) AS n FROM iv)"""


def run_sql(name: str, ks: list[int], extra: str = "", points: bool = False) -> str:
    """CTEs that try every target for each k, as far as ``best`` (k, cost, n_cuts) and ``run`` with the cuts."""
    return f"""
        WITH RECURSIVE {index_sql(name, extra)},
        asked AS (SELECT unnest({list(map(int, ks))}) AS k),
        bound AS (
            SELECT k, greatest((n + k) // (k + 1), (SELECT max(started - finished + here) FROM idx)) AS lo,
                   least(n, (n + k) // (k + 1) + (SELECT max(started - finished) + max(here) FROM idx) - 1) AS hi FROM asked, total
        ),
        targets AS (SELECT k, unnest(range(CAST(lo AS BIGINT), CAST(hi AS BIGINT) + 1)) AS t FROM bound),
        run(k, t, pos, v, size, finished) AS (
            SELECT k, t, 0, CAST(NULL AS BIGINT), CAST(NULL AS BIGINT), CAST(0 AS BIGINT) FROM targets
            UNION ALL
            SELECT r.k, r.t, r.pos + 1, i.v, i.started - r.finished, i.finished
            FROM run r ASOF JOIN idx i ON r.finished + r.t >= i.started
            WHERE r.pos < r.k AND (SELECT n FROM total) - r.finished > r.t AND (r.v IS NULL AND i.started > 0 OR i.v > r.v)
        ),
        done AS (SELECT k, t, min(pos) AS pos FROM run WHERE (SELECT n FROM total) - finished <= t GROUP BY k, t),
        best AS (SELECT k, min(t) AS cost, min_by(pos, t) AS n_cuts FROM done GROUP BY k)"""


# ---- queries

Q: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        Q[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


def answers(spark: SparkSession, rows: list[P.Answer]) -> DataFrame:
    return spark.createDataFrame([(a.k, int(a.cost), a.n_cuts) for a in rows], "k long, cost long, n_cuts long")


def _best(name, ks, extra=""):
    return run_sql(name, ks, extra) + " SELECT CAST(k AS BIGINT) AS k, CAST(cost AS BIGINT) AS cost, CAST(n_cuts AS BIGINT) AS n_cuts FROM best"


for _name in ("ev", "et", "oc", "lp", "ls", "cv"):
    query(f"versions_{_name}", f"SELECT CAST(obj AS VARCHAR) AS obj, s, e FROM ({SET_SQL[_name]})")(lambda spark, d, f=SETS[_name]: f(spark, d).withColumn("obj", F.col("obj").cast("string")))
for _name, _key in (("ol", "spans_ol"), ("dr", "ranges_dr")):
    query(_key, SET_SQL[_name])(lambda spark, d, f=SETS[_name]: f(spark, d))
for _name in ("pt", "po", "pe", "pn"):
    query(f"points_{_name}", f"SELECT obj, s FROM ({SET_SQL[_name]})")(lambda spark, d, f=SETS[_name]: f(spark, d).select("obj", "s"))

_SLOPE = "CAST(embedding[i + 2] AS DOUBLE) - CAST(embedding[i + 1] AS DOUBLE)"


@query("segments_vs", f"SELECT vec_id AS obj, i AS s, i + 1 AS e, round({_SLOPE}, 6) + 0 AS slope, round(CAST(embedding[i + 1] AS DOUBLE) - ({_SLOPE}) * i, 6) + 0 AS intercept FROM embeddings, range(0, 63) r(i)")
def segments_vs(spark, d):
    return vs(spark, d).select("obj", "s", "e", (F.round("val.slope", 6) + 0).alias("slope"), (F.round("val.intercept", 6) + 0).alias("intercept"))


@query("segments_fixed_vs", "SELECT vec_id AS obj, i * 4 AS s, least(i * 4 + 4, 63) AS e FROM embeddings, range(0, 16) r(i)")
def segments_fixed_vs(spark, d):
    return I.segments(load(spark, d, "embeddings"), "vec_id", "embedding", "fixed", 4).select("obj", "s", "e")


@query("segments_adaptive_vs")
def segments_adaptive_vs(spark, d):
    return I.segments(load(spark, d, "embeddings"), "vec_id", "embedding", "adaptive", eps=0.1).select("obj", "s", "e", "val.slope", "val.intercept")


@query("versions_point_ev", f"SELECT obj, s, coalesce(e, s) AS e FROM ({SET_SQL['ev']})")
def versions_point_ev(spark, d):
    return I.versions(load(spark, d, "events"), ["user_id"], "ts", ["event_id"], open_end="point")


@query("profile_oc", f"SELECT count(*) AS n, count(*) FILTER (WHERE s = e) AS points, count(*) FILTER (WHERE e IS NULL) AS open, min(s) AS first, max(s) AS last FROM ({SET_SQL['oc']})")
def profile_oc(spark, d):
    return I.profile(oc(spark, d)).select("n", "points", "open", "first", "last")


for _name in ("ev", "oc", "ls", "ol", "cv", "vs", "dr"):
    query(f"cover_index_{_name}", f"WITH {index_sql(_name)} SELECT v, started, here, finished, started - finished AS sigma FROM idx")(
        lambda spark, d, f=SETS[_name]: X.with_cover(X.build_cover_index(f(spark, d))).select("v", "started", "here", "finished", "sigma")
    )


@query("cover_rows_oc", f"""
    WITH iv AS ({SET_SQL['oc']}), starts AS (SELECT DISTINCT s AS v FROM iv),
    covered AS (SELECT v, (SELECT count(*) FROM iv WHERE s < v AND (e IS NULL OR e > v)) AS sigma FROM starts)
    SELECT obj, s, e, sigma, row_number() OVER (PARTITION BY s ORDER BY e NULLS LAST, obj) - 1 AS delta FROM iv JOIN covered ON s = v
""")  # fmt: skip
def cover_rows_oc(spark, d):
    rows = oc(spark, d)
    return X.cover_rows(rows, X.build_cover_index(rows)).select("obj", "s", "e", "sigma", "delta")


def _some_values(index: Arrays) -> list[int]:
    """Nine values spread over the starts, and the middles between neighbours of them."""
    at = index.v[np.linspace(0, len(index) - 1, 9).astype(int)]
    return sorted({int(v) for v in (*at, *((at[1:] + at[:-1]) // 2))})


_VALUES = """arr AS (SELECT list(v ORDER BY v) AS vs FROM (SELECT DISTINCT s AS v FROM iv)),
    nine AS (SELECT i, vs[CAST(floor(i * (len(vs) - 1) / 8.0) AS BIGINT) + 1] AS v FROM arr, range(0, 9) r(i)),
    vals AS (SELECT DISTINCT v FROM (SELECT v FROM nine UNION ALL SELECT (a.v + b.v) // 2 FROM nine a JOIN nine b ON b.i = a.i + 1))"""


@query("counts_at_ls", f"""
    WITH iv AS ({SET_SQL['ls']}), {_VALUES}
    SELECT v, count(*) FILTER (WHERE s < v) AS n_before, count(*) FILTER (WHERE s = v) AS n_at, count(*) FILTER (WHERE s > v) AS n_after,
           count(*) FILTER (WHERE s < v AND (e IS NULL OR e > v)) AS n_cover FROM vals, iv GROUP BY v
""")  # fmt: skip
def counts_at_ls(spark, d):
    rows = ls(spark, d)
    return X.counts_at(rows, _some_values(Arrays.of(X.build_cover_index(rows))))


@query("snap_cuts_oc", f"WITH iv AS ({SET_SQL['oc']}), {_VALUES} SELECT v AS cut, (SELECT min(s) FROM iv WHERE s >= v) AS snapped FROM vals")
def snap_cuts_oc(spark, d):
    index = Arrays.of(X.build_cover_index(oc(spark, d)))
    return spark.createDataFrame([(c, (P.snap_cuts([c], index) or [None])[0]) for c in _some_values(index)], "cut long, snapped long")


for _name in ("ev", "oc", "ol", "ls"):
    query(f"range_bound_{_name}", run_sql(_name, [1, 8, 40, 200]).split("targets AS")[0].rstrip().rstrip(",") + " SELECT CAST(k AS BIGINT) AS k, CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi FROM bound")(
        lambda spark, d, f=SETS[_name]: spark.createDataFrame([(k, *P.range_bound(index, k)) for index in [X.build_cover_index(f(spark, d))] for k in (1, 8, 40, 200)], "k long, lo long, hi long")
    )


@query("probe_ev", run_sql("ev", [8]).replace("targets AS (SELECT k, unnest(range(CAST(lo AS BIGINT), CAST(hi AS BIGINT) + 1)) AS t FROM bound)", "targets AS (SELECT 8 AS k, CAST(n * i / 20 AS BIGINT) AS t FROM total, range(1, 12) r(i))") + " SELECT CAST(targets.t AS BIGINT) AS t, done.pos IS NOT NULL AS feasible, CAST(done.pos AS BIGINT) AS n_cuts FROM targets LEFT JOIN done USING (k, t)")
def probe_ev(spark, d):
    index = source_of(X.build_cover_index(ev(spark, d)))
    rows = [(t, a.feasible, a.n_cuts if a.feasible else None) for t in (index.n * i // 20 for i in range(1, 12)) for a in [P.place_on(index, 8, t)]]
    return spark.createDataFrame(rows, "t long, feasible boolean, n_cuts long")


for _name in ("ev", "et", "oc", "lp", "ls", "ol", "cv", "vs", "dr"):
    for _k in (8, 40):
        query(f"leap_{_name}_k{_k}", _best(_name, [_k]))(lambda spark, d, f=SETS[_name], k=_k: answers(spark, [P.solve_leap(X.build_cover_index(f(spark, d)), k)]))
for _name in ("pt", "po", "pe", "pn"):
    query(f"leap_{_name}_k40", _best(_name, [40]))(lambda spark, d, f=SETS[_name]: answers(spark, [P.solve_leap(X.build_cover_index(f(spark, d)), 40)]))
    query(f"bisect_{_name}_k40", _best(_name, [40]))(lambda spark, d, f=SETS[_name]: answers(spark, [B.solve_points_bisect(f(spark, d), 40)]))
for _name in ("ev", "et", "oc", "lp", "ls"):
    query(f"starts_only_{_name}_k40", _best(_name, [40], f"SELECT obj, s, s AS e FROM ({SET_SQL[_name]})"))(lambda spark, d, f=SETS[_name]: answers(spark, [P.solve_leap(X.build_cover_index(I.starts_only(f(spark, d))), 40)]))


def _cuts_sql(name, k, extra=""):
    """The cuts at the optimum, with the buckets' sizes recounted from the intervals."""
    return run_sql(name, [k], extra) + """,
        cut AS (SELECT r.pos, r.v FROM run r JOIN best b ON r.t = b.cost WHERE r.pos > 0 AND r.pos <= b.n_cuts),
        edge AS (SELECT pos, lag(v) OVER (ORDER BY pos) AS a, v AS b, v FROM cut UNION ALL SELECT max(pos) + 1, max(v), NULL, NULL FROM cut)
        SELECT CAST(pos AS INTEGER) AS pos, v, (SELECT count(*) FROM iv WHERE CASE WHEN s = e THEN (a IS NULL OR s >= a) AND (b IS NULL OR s < b)
            ELSE (b IS NULL OR s < b) AND (a IS NULL OR e IS NULL OR e > a) END) AS size FROM edge"""


for _name, _k in (("ev", 8), ("ls", 40), ("oc", 8), ("vs", 8)):
    query(f"cuts_{_name}_k{_k}", _cuts_sql(_name, _k))(lambda spark, d, f=SETS[_name], k=_k: P.answer_rows(spark, P.solve_leap(X.build_cover_index(f(spark, d)), k)))
query("lanes_ev_k40_h5", _cuts_sql("ev", 40))(lambda spark, d: P.answer_rows(spark, P.solve_lanes(X.build_cover_index(ev(spark, d)), 40, 5)))


@query("tree_ev_k40", _cuts_sql("ev", 40))
def tree_ev_k40(spark, d):
    return P.answer_rows(spark, solve_tree(CountTree.build(ev(spark, d)), 40))


@query("walk_ev_k40_h5", _cuts_sql("ev", 40))
def walk_ev_k40_h5(spark, d):
    store = BlockStore.write(X.build_cover_index(ev(spark, d), blocks=8), Scratch(spark, "store").path())
    return P.answer_rows(spark, solve_walk(store, 40, 5))


for _name, _solve in (("leap", P.solve_leap), ("lanes", P.solve_lanes)):
    query(f"{_name}_beyond_memory_ls_k8", _cuts_sql("ls", 8))(lambda spark, d, solve=_solve: P.answer_rows(spark, solve(X.build_cover_index(ls(spark, d), blocks=4), 8, max_rows=100)))
query("curve_beyond_memory_ls", _best("ls", [2, 8, 40]))(lambda spark, d: answers(spark, QueryableCuts(X.build_cover_index(ls(spark, d), blocks=4), max_rows=100).curve([2, 8, 40])))


@query("paged_ls_k8", _cuts_sql("ls", 8))
def paged_ls_k8(spark, d):
    store = BlockStore.write(X.build_cover_index(ls(spark, d), blocks=4), Scratch(spark, "store").path())
    return P.answer_rows(spark, solve_paged(store, 8))


@query("place_scan_oc", _cuts_sql("oc", 8).split("edge AS")[0].rstrip().rstrip(",") + " SELECT CAST(pos AS INTEGER) AS pos, v FROM cut")
def place_scan_oc(spark, d):
    scratch, index = Scratch(spark, "store"), X.build_cover_index(oc(spark, d))
    store, out = BlockStore.write(index, scratch.path()), scratch.path()
    place_scan(store, 8, P.solve_leap(index, 8).cost, out)
    return spark.read.parquet(out)


@query("probe_lanes_ev", run_sql("ev", [40]) + " SELECT CAST(k AS BIGINT) AS k, CAST(cost AS BIGINT) AS found FROM best")
def probe_lanes_ev(spark, d):
    """All targets of the range as lanes, dealt over tasks."""
    index = source_of(X.build_cover_index(ev(spark, d)))
    low, high = P.range_bound(index, 40)
    return spark.createDataFrame([(40, P.probe_lanes_spread(spark, index, 40, range(low, high + 1)))], "k long, found long")


query("lanes_all_h_ls", f"WITH b AS ({_best('ls', [40])}) SELECT CAST(h AS INTEGER) AS h, cost, n_cuts FROM b, range(1, 11) r(h)")(
    lambda spark, d: spark.createDataFrame([(h, a.cost, a.n_cuts) for index in [Arrays.of(X.build_cover_index(ls(spark, d)))] for h in range(1, 11) for a in [P.solve_lanes(index, 40, h)]], "h int, cost long, n_cuts long")
)


_ROUNDS = """
    rounds(k, h, round, low, high, best, targets) AS (
        SELECT k, h, 0, CAST(lo AS BIGINT), CAST(hi AS BIGINT), CAST(cost AS BIGINT), CAST([] AS BIGINT[]) FROM start
        UNION ALL
        SELECT k, h, round + 1, CASE WHEN len(list_filter(ts, lambda t: t < best)) > 0 THEN list_max(list_filter(ts, lambda t: t < best)) + 1 ELSE low END,
               CASE WHEN len(list_filter(ts, lambda t: t >= best)) > 0 THEN list_min(list_filter(ts, lambda t: t >= best)) ELSE high END, best, ts
        FROM (SELECT *, CASE WHEN high - low <= h THEN range(low, high) ELSE list_sort(list_distinct(list_transform(range(1, CAST(h + 1 AS BIGINT)), lambda j: low + (j * (high - low) + h) // (h + 1)))) END AS ts
              FROM rounds WHERE low < high)
    )"""


@query("shrink_trace_ev", run_sql("ev", [40]) + f""", start AS (SELECT best.k, 5 AS h, 1 AS lo, n AS hi, cost FROM best, total), {_ROUNDS}
    SELECT CAST(r.round + 1 AS INTEGER) AS round, r.low, r.high, x.targets, list_min(list_filter(x.targets, lambda t: t >= r.best)) AS found, x.low AS new_low, x.high AS new_high
    FROM rounds r JOIN rounds x ON x.round = r.round + 1""")  # fmt: skip
def shrink_trace_ev(spark, d):
    trace: list = []
    P.solve_lanes(X.build_cover_index(ev(spark, d)), 40, 5, bound="wide", trace=trace)
    return spark.createDataFrame([tuple(t.values()) for t in trace], "round int, low long, high long, targets array<long>, found long, new_low long, new_high long")


@query("search_effort_ls", run_sql("ls", [8, 40]) + f""", start AS (SELECT best.k, unnest([1, 2, 5, 10]) AS h, lo, hi, cost FROM best JOIN bound USING (k)), {_ROUNDS},
    halves(k, low, high, best, probes) AS (
        SELECT k, CAST(lo AS BIGINT), CAST(hi AS BIGINT), CAST(cost AS BIGINT), 0 FROM best JOIN bound USING (k)
        UNION ALL SELECT k, CASE WHEN best <= (low + high) // 2 THEN low ELSE (low + high) // 2 + 1 END, CASE WHEN best <= (low + high) // 2 THEN (low + high) // 2 ELSE high END, best, probes + 1 FROM halves WHERE low < high
    ), steps AS (SELECT k, max(probes) AS probes FROM halves GROUP BY k)
    SELECT CAST(r.k AS BIGINT) AS k, CAST(r.h AS INTEGER) AS h, CAST(any_value(probes) AS INTEGER) AS probes, CAST(max(round) AS INTEGER) AS rounds FROM rounds r JOIN steps USING (k) GROUP BY r.k, r.h""")  # fmt: skip
def search_effort_ls(spark, d):
    """Probes of the bisection, and rounds of h lanes."""
    index = Arrays.of(X.build_cover_index(ls(spark, d)))
    rows = [(k, h, P.solve_leap(index, k).probes, P.solve_lanes(index, k, h).rounds) for k in (8, 40) for h in (1, 2, 5, 10)]
    return spark.createDataFrame(rows, "k long, h int, probes int, rounds int")


@query("lanes_early_stop_ev", run_sql("ev", [40]) + """, asked_t AS (SELECT CAST(unnest(range(CAST(lo AS BIGINT), CAST(hi AS BIGINT) + 1, 8)) AS BIGINT) AS t FROM bound)
    SELECT t, t >= cost AS stopped, t IN (SELECT t FROM done) AS whole FROM asked_t, best""")  # fmt: skip
def lanes_early_stop_ev(spark, d):
    """Lanes that stop above one found feasible, and lanes that all run on."""
    index = source_of(X.build_cover_index(ev(spark, d)))
    low, high = P.range_bound(index, 40)
    ts = np.arange(low, high + 1, 8)
    rows = [(int(t), bool(a), bool(b)) for t, a, b in zip(ts, P.lanes_on(index, 40, ts), P.lanes_on(index, 40, ts, early_stop=False), strict=True)]
    return spark.createDataFrame(rows, "t long, stopped boolean, whole boolean")


_LANE_SETS = ("ev", "oc", "ls")
_LANE_SQL = " UNION ALL ".join(f"SELECT 3 * count(DISTINCT s) AS m FROM ({SET_SQL[n]})" for n in _LANE_SETS)


@query("max_lanes", f"SELECT CAST(m AS BIGINT) AS memory_words, CAST(b AS BIGINT) AS block_words, CAST(w AS BIGINT) AS lane_words, CAST(greatest(1, (m - 2 * b) // w) AS BIGINT) AS lanes FROM ({_LANE_SQL}), (SELECT unnest([128, 512]) AS b), (SELECT unnest([3, 8]) AS w)")
def max_lanes(spark, d):
    """Lanes in as many words as the indexes of three sets have."""
    words = [3 * SETS[n](spark, d).agg(F.countDistinct("s")).first()[0] for n in _LANE_SETS]
    rows = [(m, b, w, P.max_lanes(m, b, w)) for m in words for b in (128, 512) for w in (3, 8)]
    return spark.createDataFrame(rows, "memory_words long, block_words long, lane_words long, lanes long")


for _name, _k in (("cv", 2), ("oc", 8)):
    query(f"place_reasons_{_name}", run_sql(_name, [_k]).replace("targets AS (SELECT k, unnest(range(CAST(lo AS BIGINT), CAST(hi AS BIGINT) + 1)) AS t FROM bound)", f"targets AS (SELECT {_k} AS k, CAST(n * i // 24 AS BIGINT) AS t FROM total, range(0, 26) r(i))") + """
        SELECT t, d.pos IS NOT NULL AS feasible, CASE WHEN d.pos IS NOT NULL THEN '' WHEN last = k THEN 'tail' WHEN last = 0 THEN 'group' ELSE 'stuck' END AS reason, CAST(coalesce(d.pos, last) AS BIGINT) AS n_cuts
        FROM (SELECT k, t, max(pos) AS last FROM run GROUP BY k, t) LEFT JOIN done d USING (k, t)""")(  # fmt: skip
        lambda spark, d, f=SETS[_name], k=_k: spark.createDataFrame(
            [(t, a.feasible, a.reason, a.n_cuts) for index in [Arrays.of(X.build_cover_index(f(spark, d)))] for t in (index.n * i // 24 for i in range(26)) for a in [place(index, k, t)]], "t long, feasible boolean, reason string, n_cuts long"
        )
    )


@query("presorted_index_ev", f"WITH {index_sql('ev')} SELECT v, started, here, finished FROM idx")
def presorted_index_ev(spark, d):
    """From rows in order of their starts, with the bounds of their parts given."""
    rows = Scratch(spark, "sorted").keep(ev(spark, d).sort("s"))
    a, b = rows.agg(F.min("s"), F.max("s")).first()
    return X.build_cover_index(rows, presorted=True, bounds=[a + (b - a) * i // 8 for i in range(1, 8)]).drop("block_id")


for _eighths in (1, 2, 4, 8):
    query(f"scaling_ev_{_eighths}of8", _best("ev", [40], SET_SQL["ev"].replace("FROM events", f"FROM events WHERE event_id % 8 < {_eighths}")))(
        lambda spark, d, n=_eighths: answers(spark, [P.solve_leap(X.build_cover_index(I.versions(subset(load(spark, d, "events"), "event_id", 8, n), ["user_id"], "ts", ["event_id"])), 40)])
    )


@query("pages_of_placement_ev", run_sql("ev", [10, 40, 160]) + """, numbered AS (SELECT v, row_number() OVER (ORDER BY v) - 1 AS i FROM idx),
    cut AS (SELECT r.k, r.pos, i FROM run r JOIN best b ON r.k = b.k AND r.t = b.cost JOIN numbered USING (v) WHERE r.pos > 0 AND r.pos <= b.n_cuts),
    leapt AS (SELECT k, i, i - lag(i) OVER (PARTITION BY k ORDER BY pos) AS leap FROM cut)
    SELECT CAST(k AS BIGINT) AS k, count(DISTINCT i // 170) AS pages, count(*) AS touches, round(1 - count(DISTINCT i // 170) / count(*), 6) AS hit_rate, round(coalesce(avg(leap), 0), 4) AS mean_leap FROM leapt GROUP BY k""")  # fmt: skip
def pages_of_placement_ev(spark, d):
    """Index pages that the placement at the optimum touches, their hit rate and the rows between two touches."""
    index = source_of(X.build_cover_index(ev(spark, d)))
    rows = []
    for k in (10, 40, 160):
        meter = M.IoMeter(cached_pages=1 << 30)
        P.place_on(index, k, P.solve_leap(index, k).cost, meter.touch)
        rows.append((k, meter.reads, meter.accesses, round(meter.hit_rate, 6), round(meter.mean_leap, 4)))
    return spark.createDataFrame(rows, "k long, pages long, touches long, hit_rate double, mean_leap double")


_KS = [1, 2, 4, 8, 16, 32, 64]
query("curve_ev", _best("ev", _KS))(lambda spark, d: answers(spark, QueryableCuts(X.build_cover_index(ev(spark, d))).curve(_KS)))
query("curve_vs", _best("vs", _KS))(lambda spark, d: answers(spark, QueryableCuts(X.build_cover_index(vs(spark, d))).curve(_KS)))
query("queryable_tree_cv", _best("cv", [1, 3, 7]))(lambda spark, d: answers(spark, QueryableCuts(CountTree.build(cv(spark, d))).curve([1, 3, 7])))
query("resolve_each_k_cv", _best("cv", [1, 3, 7]))(lambda spark, d: answers(spark, B.resolve_each_k(X.build_cover_index(cv(spark, d)), [1, 3, 7])))


def _cost_only(sql):
    return f"SELECT k, cost FROM ({sql})"


query("dp_cv_k3", _cost_only(_best("cv", [3])))(lambda spark, d: answers(spark, [B.quadratic_dp(X.build_cover_index(cv(spark, d)), 3)]).select("k", "cost"))
query("dp_oc_k3", _cost_only(_best("oc", [3])))(lambda spark, d: answers(spark, [B.quadratic_dp(X.build_cover_index(oc(spark, d)), 3)]).select("k", "cost"))
query("dp_ls_k2", _cost_only(_best("ls", [2])))(lambda spark, d: answers(spark, [B.quadratic_dp(X.build_cover_index(ls(spark, d)), 2)]).select("k", "cost"))
query("dp_vs_k8", _cost_only(_best("vs", [8])))(lambda spark, d: answers(spark, [B.quadratic_dp(X.build_cover_index(vs(spark, d)), 8)]).select("k", "cost"))


def _quantile_cuts(spark, d, name, k):
    """A set and its optimal cuts; the intervals are written once and read by the index and by what uses the cuts."""
    rows = Scratch(spark, name).keep(SETS[name](spark, d))
    return rows, P.solve_leap(X.build_cover_index(rows), k).cuts


_CUTS = "cut AS (SELECT r.pos, r.v FROM run r JOIN best b ON r.t = b.cost WHERE r.pos > 0 AND r.pos <= b.n_cuts), edge AS (SELECT pos - 1 AS bucket, lag(v) OVER (ORDER BY pos) AS a, v AS b FROM cut UNION ALL SELECT max(pos), max(v), NULL FROM cut)"
_IN = "CASE WHEN s = e THEN (a IS NULL OR s >= a) AND (b IS NULL OR s < b) ELSE (b IS NULL OR s < b) AND (a IS NULL OR e IS NULL OR e > a) END"


@query("assign_ev_k8", run_sql("ev", [8]) + f", {_CUTS} SELECT obj, s, e, CAST(bucket AS INTEGER) AS bucket FROM iv JOIN edge ON {_IN}")
def assign_ev_k8(spark, d):
    rows, cuts = _quantile_cuts(spark, d, "ev", 8)
    return A.assign(rows, cuts)


@query("assign_clip_ls_k8", run_sql("ls", [8]) + f", {_CUTS} SELECT obj, greatest(s, coalesce(a, s)) AS s, CASE WHEN s = e THEN e WHEN e IS NULL THEN b WHEN b IS NULL THEN e ELSE least(e, b) END AS e, CAST(bucket AS INTEGER) AS bucket FROM iv JOIN edge ON {_IN}")
def assign_clip_ls_k8(spark, d):
    rows, cuts = _quantile_cuts(spark, d, "ls", 8)
    return A.assign(rows, cuts, clip=True)


for _name in ("ol", "oc", "pt"):
    query(f"sizes_{_name}_k8", run_sql(_name, [8]) + f", {_CUTS} SELECT CAST(bucket AS INTEGER) AS bucket, count(s) AS n FROM edge LEFT JOIN iv ON {_IN} GROUP BY bucket")(
        lambda spark, d, name=_name: A.bucket_sizes(*_quantile_cuts(spark, d, name, 8))
    )


@query("sizes_any_cuts_oc", f"""
    WITH iv AS ({SET_SQL['oc']}), {_VALUES}, cut AS (SELECT v, row_number() OVER (ORDER BY v) AS pos FROM vals),
    edge AS (SELECT pos - 1 AS bucket, lag(v) OVER (ORDER BY pos) AS a, v AS b FROM cut UNION ALL SELECT max(pos), max(v), NULL FROM cut)
    SELECT CAST(bucket AS INTEGER) AS bucket, count(s) AS n FROM edge LEFT JOIN iv ON {_IN} GROUP BY bucket
""")  # fmt: skip
def sizes_any_cuts_oc(spark, d):
    rows = oc(spark, d)
    return A.bucket_sizes(rows, _some_values(Arrays.of(X.build_cover_index(rows))))


_BALANCED = {k: ("ev", "et", "oc", "lp", "ls", "cv", "vs", "dr", "pt", "po", "pe", "pn") for k in (8, 200)} | {40: tuple(SETS)}
_BALANCE_SQL = """SELECT * FROM ({run}, {cuts}, sized AS (SELECT bucket, count(s) AS n FROM edge LEFT JOIN iv ON {inside} GROUP BY bucket)
    SELECT '{name}' AS name, max(n) AS largest, round(avg(n), 6) AS mean, round(stddev_pop(n), 4) AS sd, count(*) AS buckets, round(sum(n) / (SELECT n FROM total), 6) AS replication FROM sized)"""


def _balance(spark, d, k):
    """Largest, mean and deviation of the buckets at the optimum, and rows stored for each interval."""
    out = []
    for name in _BALANCED[k]:
        index = source_of(X.build_cover_index(SETS[name](spark, d)))
        a = P.solve_leap(index, k)
        b = M.balance(a.sizes, index.n)
        out.append((name, b["max"], round(b["mean"], 6), round(b["sd"], 4), b["buckets"], round(M.replication(a.sizes, index.n), 6)))
    return spark.createDataFrame(out, "name string, largest long, mean double, sd double, buckets long, replication double")


for _k in (8, 40, 200):
    query(f"balance_all_k{_k}", " UNION ALL ".join(_BALANCE_SQL.format(run=run_sql(n, [_k]), cuts=_CUTS.replace("UNION ALL SELECT max(pos), max(v), NULL FROM cut", "UNION ALL SELECT coalesce(max(pos), 0), max(v), NULL FROM cut"), inside=_IN, name=n) for n in _BALANCED[_k]))(
        lambda spark, d, k=_k: _balance(spark, d, k)
    )


def _ls_store(spark, d, k=8):
    rows = Scratch(spark, "ls").keep(ls(spark, d))
    answer = P.solve_leap(X.build_cover_index(rows), k)
    return rows, S.write_buckets(rows, answer.cuts, Scratch(spark, "buckets").path(), largest=answer.cost)


_MIDDLE = "mid AS (SELECT (min(s) + max(s)) // 2 AS t, (max(s) - min(s)) // 20 AS w FROM iv)"
_ALIVE = "(s <= t AND (e IS NULL OR e > t OR (s = e AND s = t)))"


def _middle(rows):
    a, b = rows.agg(F.min("s"), F.max("s")).first()
    return (a + b) // 2, (b - a) // 20


@query("stab_ls", f"WITH iv AS ({SET_SQL['ls']}), {_MIDDLE} SELECT obj, s, e FROM iv, mid WHERE {_ALIVE}")
def stab_ls(spark, d):
    rows, store = _ls_store(spark, d)
    return S.stab(store, _middle(rows)[0]).select("obj", "s", "e")


@query("overlap_ls", f"WITH iv AS ({SET_SQL['ls']}), {_MIDDLE} SELECT obj, s, e FROM iv, mid WHERE s < t + w AND (e IS NULL OR e > t - w OR (s = e AND s >= t - w))")
def overlap_ls(spark, d):
    rows, store = _ls_store(spark, d)
    t, w = _middle(rows)
    return S.overlap(store, t - w, t + w).select("obj", "s", "e")


@query("as_of_ev", f"WITH iv AS ({SET_SQL['ev']}), probes AS (SELECT user_id AS obj, epoch_us(ts) + 3600000000 AS t FROM events) SELECT p.obj, p.t, iv.s, iv.e FROM probes p LEFT JOIN iv ON p.obj = iv.obj AND iv.s <= p.t AND (iv.e IS NULL OR iv.e > p.t)")
def as_of_ev(spark, d):
    """The versions alive an hour after each event."""
    from .functions.axis import to_axis

    rows, cuts = _quantile_cuts(spark, d, "ev", 8)
    events = load(spark, d, "events")
    return S.as_of(rows, events.select(F.col("user_id").alias("obj"), (to_axis(events, "ts") + 3_600_000_000).alias("t")), cuts)


@query("overlap_join_dr", f"WITH iv AS (SELECT obj, s, e FROM ({SET_SQL['dr']}) WHERE e > s) SELECT a.obj AS a_obj, a.s AS a_s, b.obj AS b_obj, b.s AS b_s FROM iv a JOIN iv b ON a.s < b.e AND b.s < a.e")
def overlap_join_dr(spark, d):
    """All document ranges with all that lie at the same positions of any source: about twice the sources for each."""
    rows = dr(spark, d)
    k = min(4096, max(8, rows.count() // 500))
    joined = S.overlap_join(rows, rows, P.solve_leap(X.build_cover_index(rows), k).cuts)
    return joined.select("a_obj", "a_s", "b_obj", "b_s")


@query("alive_objects_ls", f"WITH iv AS ({SET_SQL['ls']}), {_MIDDLE} SELECT DISTINCT obj FROM iv, mid WHERE s < t + w // 10 AND e > s AND e > t")
def alive_objects_ls(spark, d):
    rows = ls(spark, d).where("e > s")
    t, w = _middle(ls(spark, d))
    return S.alive_objects(rows, t, t + w // 10)


def _ops(spark, d):
    """Deletes and shifted copies of ten versions' worth of fixed events."""
    rows = ev(spark, d).where("e is not null")
    log = load(spark, d, "events")
    from .functions.axis import to_axis

    chosen = log.where("event_id % 1000 = 7").select(to_axis(log, "ts").alias("s"))
    old = rows.join(F.broadcast(chosen), "s").select("s", "e")
    return old.select(F.lit(-1).alias("op"), "s", "e").unionByName(old.select(F.lit(1).alias("op"), (F.col("s") + 86_400_000_000).alias("s"), (F.col("e") + 2 * 86_400_000_000).alias("e")))


_CHANGED = f"""WITH old AS ({SET_SQL['ev']}), hit AS (SELECT o.* FROM old o JOIN events v ON epoch_us(v.ts) = o.s WHERE v.event_id % 1000 = 7 AND o.e IS NOT NULL)
    SELECT obj, s, e FROM old WHERE NOT EXISTS (SELECT 1 FROM hit WHERE hit.s = old.s AND hit.obj = old.obj) UNION ALL SELECT obj, s + 86400000000, e + 172800000000 FROM hit"""
query("updates_tree_ev", _best("ev", [8, 40], _CHANGED))(lambda spark, d: answers(spark, [solve_tree(tree, k) for tree in [CountTree.build(ev(spark, d)).apply(_ops(spark, d))] for k in (8, 40)]))
query("updates_patch_ev", _best("ev", [8, 40], _CHANGED))(lambda spark, d: answers(spark, [P.solve_leap(index, k) for index in [source_of(X.patch_index(X.endpoint_counts(ev(spark, d)), _ops(spark, d))[0].index(X.BLOCK_VALUES // X.PATCH_VALUES))] for k in (8, 40)]))


_LEVELS = """step AS (SELECT length(bin((max(v) - min(v)) // count(*))) + 8 AS s, min(v) AS lo, max(v) AS hi FROM per_value),
    lv AS (SELECT 0 AS level, 0 AS shift, lo, hi FROM step UNION ALL SELECT level + 1, CASE WHEN level = 0 THEN s ELSE shift + 8 END, l.lo, l.hi FROM lv l, step WHERE (l.hi >> l.shift) - (l.lo >> l.shift) >= 256)"""


@query("tree_nodes_ls", f"""WITH RECURSIVE {index_sql('ls')},
    {_LEVELS}
    SELECT CAST(level AS INTEGER) AS level, v >> shift AS node, CAST(sum(st) AS BIGINT) AS n_start, CAST(sum(en) AS BIGINT) AS n_end, CAST(sum(pt) AS BIGINT) AS n_point FROM per_value, lv GROUP BY ALL""")
def tree_nodes_ls(spark, d):
    return CountTree.build(ls(spark, d)).nodes


@query("tree_count_at_ls", f"WITH iv AS ({SET_SQL['ls']}), {_VALUES} SELECT v, count(*) FILTER (WHERE s < v) AS started, count(*) FILTER (WHERE s = v) AS here, count(*) FILTER (WHERE (e > s AND e <= v) OR (s = e AND s < v)) AS finished FROM vals, iv GROUP BY v")
def tree_count_at_ls(spark, d):
    rows = ls(spark, d)
    tree = CountTree.build(rows)
    return spark.createDataFrame([(v, *tree.count_at(v)) for v in _some_values(Arrays.of(X.build_cover_index(rows)))], "v long, started long, here long, finished long")


@query("tree_select_ls", f"WITH iv AS ({SET_SQL['ls']}), total AS (SELECT count(*) AS n FROM iv), ranks AS (SELECT DISTINCT CAST(n * i // 20 AS BIGINT) AS r FROM total, range(0, 20) t(i)), starts AS (SELECT s AS v, CAST(coalesce(sum(count(*)) OVER (ORDER BY s ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS started FROM iv GROUP BY s) SELECT r, max(v) AS v FROM ranks JOIN starts ON started <= r GROUP BY r")
def tree_select_ls(spark, d):
    """The last start value before which at most so many intervals start."""
    tree = CountTree.build(ls(spark, d))
    return spark.createDataFrame([(r, tree.select(r)) for r in sorted({tree.n * i // 20 for i in range(20)})], "r long, v long")


@query("payload_json_ev", run_sql("ev", [8]) + f", {_CUTS}, typed AS (SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS p, epoch_us(ts) AS s, e FROM events JOIN iv ON user_id = obj AND epoch_us(ts) = s) SELECT CAST(bucket AS INTEGER) AS bucket, count(p) AS n, CAST(sum(p) AS BIGINT) AS total, max(p) AS most FROM typed JOIN edge ON {_IN} GROUP BY bucket")
def payload_json_ev(spark, d):
    """Versions that carry a JSON payload: a field of it summed by bucket."""
    rows = I.versions(load(spark, d, "events"), ["user_id"], "ts", ["event_id"], payload=I.json_field("props", "k", "long"))
    cuts = P.solve_leap(X.build_cover_index(rows.drop("val")), 8).cuts
    return A.assign(rows, cuts).groupBy("bucket").agg(F.count("val").alias("n"), F.sum("val").alias("total"), F.max("val").alias("most"))


@query("stream_cells_ev", "SELECT epoch_us(time_bucket(INTERVAL 1 DAY, ts)) AS cell, count(*) AS n_start FROM events GROUP BY 1")
def stream_cells_ev(spark, d):
    """Starts per day of the update log read as a stream, all late rows within the watermark."""
    log = spark.readStream.schema(load(spark, d, "events").schema).parquet(f"{d}/events*.parquet")
    cells = T.endpoint_cells(log.withColumn("at", F.col("ts").cast("timestamp")), "at", "1 day", "40 days")
    return T.run_to_end(cells, "complete").select(F.unix_micros("window.start").alias("cell"), "n_start")


@query("stream_versions_ev", f"SELECT CAST(obj AS VARCHAR) AS obj, s, e FROM ({SET_SQL['ev']}) WHERE e IS NOT NULL")
def stream_versions_ev(spark, d):
    """The closed versions, from the update log as a stream with state per object."""
    from .functions.axis import to_axis

    table = load(spark, d, "events")
    log = spark.readStream.schema(table.schema).parquet(f"{d}/events*.parquet")
    ops = T.version_builder(log.select(F.col("user_id").alias("obj"), to_axis(table, "ts").alias("at")), kept=1 << 20)
    return T.replayed(T.run_to_end(ops, "append")).select("obj", "s", "e")


@query("bucket_cube_ev", run_sql("ev", [8]) + f", {_CUTS}, typed AS (SELECT event_type, epoch_us(ts) AS s, e FROM events JOIN iv ON user_id = obj AND epoch_us(ts) = s) SELECT CAST(bucket AS INTEGER) AS bucket, event_type, count(*) AS n FROM typed JOIN edge ON {_IN} GROUP BY CUBE (bucket, event_type)")
def bucket_cube_ev(spark, d):
    rows = I.versions(load(spark, d, "events"), ["user_id"], "ts", ["event_id"], payload=F.col("event_type"))
    cuts = P.solve_leap(X.build_cover_index(rows.drop("val")), 8).cuts
    return A.bucket_report(A.assign(rows, cuts).withColumnRenamed("val", "event_type"), "event_type").drop("level")


@query("top_buckets_ls", run_sql("ls", [40]) + f", {_CUTS} SELECT CAST(bucket AS INTEGER) AS bucket, count(s) AS n FROM edge LEFT JOIN iv ON {_IN} GROUP BY bucket ORDER BY n DESC, bucket LIMIT 5")
def top_buckets_ls(spark, d):
    return A.top_buckets(A.bucket_sizes(*_quantile_cuts(spark, d, "ls", 40)), 5)


@query("naive_width_ev", f"""
    WITH iv AS ({SET_SQL['ev']}), span AS (SELECT min(s) AS lo, max(s) AS hi FROM iv),
    cut AS (SELECT i AS pos, lo + (hi - lo) * i // 9 AS v FROM span, range(1, 9) r(i)),
    edge AS (SELECT pos - 1 AS bucket, lag(v) OVER (ORDER BY pos) AS a, v AS b FROM cut UNION ALL SELECT max(pos), max(v), NULL FROM cut)
    SELECT CAST(bucket AS INTEGER) AS bucket, count(s) AS n FROM edge LEFT JOIN iv ON {_IN} GROUP BY bucket
""")  # fmt: skip
def naive_width_ev(spark, d):
    rows = ev(spark, d)
    return A.bucket_sizes(rows, B.naive_cuts(rows, 8, "width"))


@query("naive_depth_ls", f"""
    WITH iv AS ({SET_SQL['ls']}), ranked AS (SELECT s, row_number() OVER (ORDER BY s) AS r, count(*) OVER () AS n FROM iv),
    cut AS (SELECT v, row_number() OVER (ORDER BY v) AS pos FROM (SELECT DISTINCT s AS v FROM ranked, range(1, 9) q(i) WHERE r = CAST(ceil(n * i / 9.0) AS BIGINT))),
    edge AS (SELECT pos - 1 AS bucket, lag(v) OVER (ORDER BY pos) AS a, v AS b FROM cut UNION ALL SELECT max(pos), max(v), NULL FROM cut)
    SELECT CAST(bucket AS INTEGER) AS bucket, count(s) AS n FROM edge LEFT JOIN iv ON {_IN} GROUP BY bucket
""")  # fmt: skip
def naive_depth_ls(spark, d):
    rows = ls(spark, d)
    return A.bucket_sizes(rows, B.naive_cuts(rows, 8, "depth"))


_GROUPED = """
    WITH RECURSIVE iv AS (SELECT event_type AS g, epoch_us(ts) AS s, lead(epoch_us(ts)) OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS e FROM events),
    ends AS (SELECT g, s AS v, 1 AS st, 0 AS en, 0 AS pt FROM iv WHERE e IS NULL OR e > s UNION ALL SELECT g, e, 0, 1, 0 FROM iv WHERE e > s UNION ALL SELECT g, s, 0, 0, 1 FROM iv WHERE e = s),
    per_value AS (SELECT g, v, sum(st) AS st, sum(en) AS en, sum(pt) AS pt FROM ends GROUP BY g, v),
    idx AS (
        SELECT g, v, CAST(sum(st + pt) OVER w - (st + pt) AS BIGINT) AS started, CAST(st + pt AS BIGINT) AS here, CAST(sum(en) OVER w + sum(pt) OVER w - pt AS BIGINT) AS finished
        FROM per_value WINDOW w AS (PARTITION BY g ORDER BY v) QUALIFY st + pt > 0
    ),
    lists AS (SELECT g, list(v ORDER BY v) AS vs, list(started ORDER BY v) AS ss, list(finished ORDER BY v) AS fs FROM idx GROUP BY g),
    bound AS (SELECT g, max(started + here) AS n, max(started - finished + here) AS low, max(started - finished) + max(here) AS more FROM idx GROUP BY g),
    targets AS (SELECT g, n, unnest(range(greatest((n + 4) // 5, low), (n + 4) // 5 + more)) AS t FROM bound),
    run(g, n, t, pos, v, finished) AS (
        SELECT g, n, t, 0, CAST(NULL AS BIGINT), CAST(0 AS BIGINT) FROM targets
        UNION ALL
        SELECT g, n, t, pos + 1, vs[place], fs[place]
        FROM (SELECT r.*, l.vs, l.ss, l.fs, len(list_filter(l.ss, lambda x: x <= r.finished + r.t)) AS place FROM run r JOIN lists l ON l.g = r.g)
        WHERE pos < 4 AND n - finished > t AND (v IS NULL AND ss[place] > 0 OR vs[place] > v)
    ),
    done AS (SELECT g, t, min(pos) AS pos FROM run WHERE n - finished <= t GROUP BY g, t)
    SELECT g AS event_type, CAST(4 AS INTEGER) AS k, CAST(min(t) AS BIGINT) AS cost, CAST(min_by(pos, t) AS INTEGER) AS n_cuts FROM done GROUP BY g
"""


@query("grouped_et_k4", _GROUPED)
def grouped_et_k4(spark, d):
    log = load(spark, d, "events")
    rows = I.versions(log, ["user_id", "event_type"], "ts", ["event_id"], payload=F.col("event_type"))
    return udfs.solve_grouped(rows.withColumnRenamed("val", "event_type"), "event_type", 4).drop("cuts")


@query("udtf_ls_k8", _cuts_sql("ls", 8))
def udtf_ls_k8(spark, d):
    udfs.register(spark)
    X.build_cover_index(ls(spark, d)).createOrReplaceTempView("minimax_idx_ls")
    return spark.sql("SELECT pos, v, size FROM minimax_cuts(TABLE(minimax_idx_ls) WITH SINGLE PARTITION ORDER BY v, k => 8)")


@query("recursive_sql_oc_k8", SQL["place_scan_oc"])
def recursive_sql_oc_k8(spark, d):
    index = Scratch(spark, "idx").keep(X.build_cover_index(oc(spark, d)))
    index.createOrReplaceTempView("minimax_idx_oc")
    return spark.sql(udfs.place_sql("minimax_idx_oc", 8, P.solve_leap(index, 8).cost)).select("pos", "v")


@query("bucket_of_pe", f"WITH iv AS ({SET_SQL['pe']}), span AS (SELECT min(s) AS lo, max(s) AS hi FROM iv) SELECT obj, CAST((SELECT count(*) FROM range(1, 101) r(i), span WHERE lo + (hi - lo) * i // 101 <= s) AS INTEGER) AS bucket FROM iv")
def bucket_of_pe(spark, d):
    rows = pe(spark, d)
    return rows.select("obj", udfs.bucket_of(spark, F.col("s"), B.naive_cuts(rows, 100, "width")).cast("int").alias("bucket"))


@query("io_model_ev")
def io_model_ev(spark, d):
    """Page reads of a whole search from the full range: bisection and lanes over an index in pages, and the tree's nodes."""
    rows, stored = [], Scratch(spark, "ev").keep(ev(spark, d))
    index = source_of(X.build_cover_index(stored))
    for k in (10, 40, 160):
        for name in ("leap", "lanes"):
            meter = M.IoMeter()
            M.search_pages(index, k, 5 if name == "lanes" else 1, meter)
            rows.append((name, k, meter.reads, meter.accesses, meter.hit_rate, meter.mean_leap))
    del index  # the driver holds one of the two at a time
    tree = CountTree.build(stored)
    for k in (10, 40, 160):
        tree.visits = 0
        solve_tree(tree, k, lo=1)
        rows.append(("tree", k, tree.visits, tree.visits, 0.0, 0.0))
    return spark.createDataFrame(rows, "method string, k int, reads long, accesses long, hit_rate double, mean_leap double")


_PAGES, _MEMORY, _LOG = "(n / 256.0)", "4096.0", "log2(n)"
_SORT, _LOG_PAGE, _LOG_MEMORY = f"({_PAGES} * greatest(1, ln({_PAGES}) / ln({_MEMORY})))", "greatest(1, ln(n) / ln(256))", "greatest(1, ln(n) / ln(1048576))"


def _half_up(x: float) -> float:
    """Three decimals, halves away from zero as in SQL."""
    whole = math.floor(x * 1000)
    return (whole + (x * 1000 - whole >= 0.5)) / 1000


_COST_SIZES = ("ev", "oc", "pt")
_COST_SIZES_SQL = " UNION ALL ".join(f"SELECT CAST(count(s) AS DOUBLE) AS n FROM ({SET_SQL[n]})" for n in _COST_SIZES)


@query("cost_model", f"""
    WITH sizes AS ({_COST_SIZES_SQL}), cuts AS (SELECT CAST(unnest([40, 5000]) AS DOUBLE) AS k), terms AS (
        SELECT n, k, 'dp' AS method, n * {_LOG} AS build, k * n * n AS answer, n * k AS space, NULL AS update_cost FROM sizes, cuts
        UNION ALL SELECT n, k, 'leap', n * {_LOG}, k * {_LOG}, n, n FROM sizes, cuts
        UNION ALL SELECT n, k, 'leap_disk', {_SORT}, least(k, {_PAGES}) * {_LOG}, {_PAGES}, {_PAGES} FROM sizes, cuts
        UNION ALL SELECT n, k, 'lanes_disk', {_SORT}, {_PAGES} * {_LOG_MEMORY}, {_PAGES}, {_PAGES} FROM sizes, cuts
        UNION ALL SELECT n, k, 'tree', n * {_LOG}, k * {_LOG} * {_LOG}, n, {_LOG} FROM sizes, cuts
        UNION ALL SELECT n, k, 'tree_disk', {_SORT}, k * {_LOG_PAGE} * {_LOG}, {_PAGES}, {_LOG_PAGE} FROM sizes, cuts
        UNION ALL SELECT n, k, 'points_bisect', 0, k * {_LOG} * {_LOG}, n, NULL FROM sizes, cuts
        UNION ALL SELECT n, k, 'points_leap', 0, k * {_LOG}, n, NULL FROM sizes, cuts)
    SELECT method, CAST(n AS BIGINT) AS n, CAST(k AS BIGINT) AS k, {', '.join(f"CAST(round({c}, 3) AS DOUBLE) AS {c}" for c in ('build', 'answer', 'space', 'update_cost'))} FROM terms
""")
def cost_model(spark, d):
    """Leading terms of each method's costs on sets as large as the given ones; an update cost of null is not given."""
    sizes = [SETS[n](spark, d).agg(F.count("s")).first()[0] for n in _COST_SIZES]
    figures = lambda m, n, k: [None if math.isnan(v) else _half_up(float(v)) for v in M.cost_model(m, n, k).values()]
    rows = [(m, n, k, *figures(m, n, k)) for m in M.COST_METHODS for n in sizes for k in (40, 5000)]
    return spark.createDataFrame(rows, "method string, n long, k long, build double, answer double, space double, update_cost double")


query("index_size", " UNION ALL ".join(f"""SELECT * FROM (WITH RECURSIVE {index_sql(n)}, {_LEVELS}, nodes AS (SELECT count(DISTINCT (level, v >> shift)) AS m FROM per_value, lv), covered AS (SELECT count(*) AS c FROM idx)
    SELECT '{n}' AS name, (SELECT count(*) FROM iv) * 16 AS interval_bytes, c * 24 AS cover_bytes, CAST(floor(m * 40 / 0.7) AS BIGINT) AS tree_bytes, round(CAST(floor(m * 40 / 0.7) AS BIGINT) / (c * 24), 4) AS ratio FROM nodes, covered)""" for n in ("ev", "ls", "oc")))(  # fmt: skip
    lambda spark, d: spark.createDataFrame(
        [
            (n, 16 * rows.count(), cover, tree, round(tree / cover, 4))
            for n in ("ev", "ls", "oc")
            for rows in [SETS[n](spark, d)]
            for counts in [X.endpoint_counts(rows)]
            for cover, tree in [(M.index_bytes(X.curves(counts).count(), "cover"), M.index_bytes(CountTree.build(counts=counts).rows(), "tree"))]
        ],
        "name string, interval_bytes long, cover_bytes long, tree_bytes long, ratio double",
    )
)


#: From order to shipment of the first nine lines.
_NINE_SQL = """SELECT l_orderkey || '|' || l_linenumber AS obj, least(epoch_us(o_orderdate), epoch_us(l_shipdate)) AS s, greatest(epoch_us(o_orderdate), epoch_us(l_shipdate)) AS e
    FROM (SELECT * FROM lineitem ORDER BY l_orderkey, l_linenumber, l_shipdate LIMIT 9) JOIN orders ON l_orderkey = o_orderkey"""


def _nine(spark, d):
    lines = load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_shipdate").orderBy("l_orderkey", "l_linenumber", "l_shipdate").limit(9)
    dates = load(spark, d, "orders").select("o_orderkey", "o_orderdate")
    return I.spans(lines.join(dates, F.col("l_orderkey") == F.col("o_orderkey")), ["l_orderkey", "l_linenumber"], "o_orderdate", "l_shipdate")


query("nine_index", f"WITH {index_sql('', _NINE_SQL)} SELECT v, started, here, finished, started - finished AS sigma FROM idx")(lambda spark, d: X.with_cover(X.build_cover_index(_nine(spark, d))).drop("block_id"))
query("nine_optima", _best("", [1, 2, 3, 4, 5], _NINE_SQL))(lambda spark, d: answers(spark, [P.solve_leap(index, k) for index in [Arrays.of(X.build_cover_index(_nine(spark, d)))] for k in (1, 2, 3, 4, 5)]))
_NINE_SIZES = f"SELECT CAST(bucket AS INTEGER) AS bucket, count(s) AS n FROM edge LEFT JOIN iv ON {_IN} GROUP BY bucket"


@query("nine_sizes_best", run_sql("", [2], _NINE_SQL) + ", " + _CUTS.replace("SELECT max(pos), max(v), NULL FROM cut", "SELECT coalesce(max(pos), 0), max(v), NULL FROM cut") + f" {_NINE_SIZES}")
def nine_sizes_best(spark, d):
    """Two cuts at the optimum."""
    rows = _nine(spark, d)
    return A.bucket_sizes(rows, P.solve_leap(X.build_cover_index(rows), 2).cuts)


@query("nine_sizes_worse", f"""
    WITH iv AS ({_NINE_SQL}), span AS (SELECT min(s) AS lo, max(s) AS hi FROM iv), cut AS (SELECT i AS pos, lo + (hi - lo) * i // 3 AS v FROM span, range(1, 3) r(i)),
    edge AS (SELECT pos - 1 AS bucket, lag(v) OVER (ORDER BY pos) AS a, v AS b FROM cut UNION ALL SELECT max(pos), max(v), NULL FROM cut) {_NINE_SIZES}""")
def nine_sizes_worse(spark, d):
    """Two cuts at even distances."""
    rows = _nine(spark, d)
    return A.bucket_sizes(rows, B.naive_cuts(rows, 2, "width"))


@query("nine_probe_t3_k3", _cuts_sql("", 3, _NINE_SQL))
def nine_probe_t3_k3(spark, d):
    """The placement of three cuts at the least target from 3 on that has one."""
    index = Arrays.of(X.build_cover_index(_nine(spark, d)))
    return P.answer_rows(spark, next(a for t in range(3, 10) for a in [place(index, 3, t)] if a.feasible))


@query("coarse_cost_ev", f"""
    WITH RECURSIVE {index_sql('ev')}, numbered AS (SELECT *, row_number() OVER (ORDER BY v) - 1 AS i FROM idx), widths AS (SELECT CAST(unnest([4, 16, 64]) AS BIGINT) AS width),
    kept AS (SELECT width, v, started, finished, width * 1000000000 + started AS place FROM numbered, widths WHERE i % width = 0),
    targets AS (SELECT width, unnest(range(CAST(n // 50 AS BIGINT), CAST(n // 10 AS BIGINT))) AS t FROM widths, total),
    run(width, t, pos, v, finished) AS (
        SELECT width, t, 0, CAST(NULL AS BIGINT), CAST(0 AS BIGINT) FROM targets
        UNION ALL
        SELECT r.width, r.t, r.pos + 1, i.v, i.finished FROM run r ASOF JOIN kept i ON r.width * 1000000000 + r.finished + r.t >= i.place
        WHERE r.pos < 40 AND i.width = r.width AND (SELECT n FROM total) - r.finished > r.t AND (r.v IS NULL AND i.started > 0 OR i.v > r.v)
    )
    SELECT CAST(width AS INTEGER) AS width, CAST(min(t) AS BIGINT) AS cost FROM run WHERE (SELECT n FROM total) - finished <= t GROUP BY width
""")
def coarse_cost_ev(spark, d):
    index = source_of(X.build_cover_index(ev(spark, d)))
    return spark.createDataFrame([(w, P.solve_coarse(index, 40, w)[0].cost) for w in (4, 16, 64)], "width int, cost long")


_COARSE = SQL["coarse_cost_ev"].replace("[4, 16, 64]", "[1, 4, 16, 64]").rsplit("SELECT CAST(width", 1)[0]


@query("coarse_ev", _COARSE + """, cost AS (SELECT width, min(t) AS cost FROM run WHERE (SELECT n FROM total) - finished <= t GROUP BY width),
    steps AS (SELECT width, lead(started, 1, (SELECT n FROM total)) OVER w - started AS c, lead(finished, 1, (SELECT n FROM total)) OVER w - finished AS e FROM kept WINDOW w AS (PARTITION BY width ORDER BY v)),
    grown AS (SELECT width, max(c) AS c, max(e) AS e FROM steps GROUP BY width),
    lows AS (SELECT greatest((n + 40) // 41, (SELECT max(started - finished + here) FROM idx)) AS lo, least(n, (n + 40) // 41 + (SELECT max(started - finished) + max(here) FROM idx) - 1) AS hi FROM total)
    SELECT CAST(width AS INTEGER) AS width, CAST(cost AS BIGINT) AS cost, CAST(greatest(lo, cost - least(c, e)) AS BIGINT) AS low, CAST(least(hi, cost) AS BIGINT) AS high,
           CAST((SELECT cost FROM cost WHERE width = 1) AS BIGINT) AS optimum FROM cost JOIN grown USING (width), lows""")
def coarse_ev(spark, d):
    """Costs with cuts at some start values only, the range each leaves for the optimum, and the optimum."""
    index = source_of(X.build_cover_index(ev(spark, d)))
    rows, optimum = [], P.solve_leap(index, 40).cost
    for width in (1, 4, 16, 64):
        a, low, high = P.solve_coarse(index, 40, width)
        rows.append((width, a.cost, low, high, optimum))
    return spark.createDataFrame(rows, "width int, cost long, low long, high long, optimum long")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The optimum for eight cuts of the events' versions."""
    return answers(spark, [P.solve_leap(X.build_cover_index(ev(spark, sf_dir)), 8)])
