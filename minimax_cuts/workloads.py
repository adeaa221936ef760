"""The experiments: one function each, rows of plain figures.

``python -m minimax_cuts.workloads SF_DIR [OUT.md] [NAME...]`` runs them and writes a report.
Times are of the search alone unless the name says otherwise; indexes are built
once per set.  I/O is page reads of the access trace through a cache (IoMeter).
"""

from __future__ import annotations

import sys
import time
from collections.abc import Callable

import numpy as np
from pyspark.sql import SparkSession

from . import queries as C
from .operators import baselines as B
from .operators import index as X
from .operators import measures as M
from .plans.kernel import Arrays, lanes, place
from .plans.queryable import QueryableCuts
from .plans.search import range_bound, shrink_range, solve_lanes, solve_leap
from .plans.tree import CountTree, solve_tree
from .plans.walk import BlockStore, solve_walk
from .sources import intervals as I
from .sources.tables import Scratch, load, subset

SERIES = ("vs", "dr", "oc")
EIGHTHS = (1, 2, 4, 8)


def seconds(f: Callable, repeat: int = 3) -> tuple[float, object]:
    best, out = float("inf"), None
    for _ in range(repeat):
        began = time.perf_counter()
        out = f()
        best = min(best, time.perf_counter() - began)
    return best, out


class Workloads:
    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.d = spark, sf_dir
        self._arrays: dict = {}
        self._trees: dict = {}

    def part(self, name: str, eighths: int = 8):
        """A set over the rows whose key's remainder by 8 is below ``eighths``."""
        if eighths == 8:
            return C.SETS[name](self.spark, self.d)
        table, objects, at, tie = {"ev": ("events", ["user_id"], "ts", ["event_id"]), "ls": ("lineitem", ["l_suppkey"], "l_shipdate", [])}[name]
        key = {"ev": "event_id", "ls": "l_orderkey"}[name]
        return I.versions(subset(load(self.spark, self.d, table), key, 8, eighths), objects, at, tie)

    def arrays(self, name: str, eighths: int = 8) -> Arrays:
        if (name, eighths) not in self._arrays:
            self._arrays[name, eighths] = Arrays.of(X.build_cover_index(self.part(name, eighths)))
        return self._arrays[name, eighths]

    def tree(self, name: str, eighths: int = 8) -> CountTree:
        if (name, eighths) not in self._trees:
            tree = CountTree.build(self.part(name, eighths))
            tree._load()
            self._trees[name, eighths] = tree
        return self._trees[name, eighths]

    # ---- in memory

    def w1_time_by_cuts(self):
        """Leap against the quadratic program, k varied."""
        for name in ("ev", "vs"):
            index = self.arrays(name)
            for k in (10, 20, 40, 80):
                leap, a = seconds(lambda: solve_leap(index, k))
                row = {"set": name, "n": index.n, "k": k, "leap_s": leap, "cost": a.cost}
                if len(index) <= 2500:
                    row["dp_s"], row["dp_cost"] = seconds(lambda: B.dp_arrays(index, k), 1)
                yield row

    def w1_two_million(self):
        """2.5 million unsorted intervals (the union of five sets), k = 40: from the intervals to the cuts."""
        parts = [C.SETS[n](self.spark, self.d).select("s", "e") for n in ("lp", "ls", "ol", "pt", "ev")]
        rows = parts[0]
        for p in parts[1:]:
            rows = rows.unionByName(p)
        rows = Scratch(self.spark, "w1").keep(rows)
        build, index = seconds(lambda: Arrays.of(X.build_cover_index(rows)), 3)
        search, a = seconds(lambda: solve_leap(index, 40))
        yield {"n": index.n, "starts": len(index), "build_s": build, "search_s": search, "total_s": build + search, "cost": a.cost, "cuts": a.n_cuts}

    def w2_time_by_size(self):
        """The same, n varied, k = 40; the program on at most 2,500 start values."""
        for name in ("ls", "ev"):
            for eighths in EIGHTHS:
                index = self.arrays(name, eighths)
                leap, a = seconds(lambda: solve_leap(index, 40))
                row = {"set": f"{name} {eighths}/8", "n": index.n, "starts": len(index), "leap_s": leap, "cost": a.cost}
                if len(index) <= 2500:
                    dp, cost = seconds(lambda: B.dp_arrays(index, 40), 1)
                    row |= {"dp_s": dp, "ratio": dp / leap, "same_cost": cost == a.cost}
                yield row

    def w3_series(self):
        for name in SERIES:
            index = self.arrays(name)
            leap, a = seconds(lambda: solve_leap(index, 40))
            row = {"set": name, "n": index.n, "starts": len(index), "leap_s": leap, "cost": a.cost}
            if len(index) <= 2500:
                row["dp_s"], _ = seconds(lambda: B.dp_arrays(index, 40), 1)
                row["ratio"] = row["dp_s"] / leap
            yield row

    # ---- lanes, pages

    def _lane_io(self, index: Arrays, k: int, h: int, bound: str = "wide") -> tuple[float, int, int]:
        """Seconds, page reads and rounds of the lane search; each round is one forward pass over the pages its lanes touch."""
        low, high = (1, index.n) if bound == "wide" else range_bound(index, k)

        def run(meter=None):
            def tester(ts):
                if meter is not None:
                    touched = set()
                    for t in ts:
                        place(index, k, int(t), lambda row: touched.add(row // meter.per_page))
                    meter.reads += len(touched)
                ok = lanes(index, k, ts)
                return int(ts[np.argmax(ok)]) if ok.any() else None

            return shrink_range(tester, low, high, h)

        took, (_, rounds) = seconds(run)
        meter = M.IoMeter()
        run(meter)
        return took, meter.reads, rounds

    def _leap_io(self, index: Arrays, k: int, bound: str = "wide") -> tuple[float, int, int]:
        took, a = seconds(lambda: solve_leap(index, k, bound=bound))
        meter = M.IoMeter()
        solve_leap(index, k, bound=bound, tester=lambda t: (meter.restart(), place(index, k, t, meter.touch))[1].feasible)
        return took, meter.reads, a.probes

    def w4_lanes(self):
        """h from 1 to 10."""
        for name, ks in (("ev", (2000, 5000, 10_000)), ("ls", (15, 40, 200))):
            index = self.arrays(name)
            for k in ks:
                for h in range(1, 11):
                    took, reads, rounds = self._lane_io(index, k, h)
                    yield {"set": name, "k": k, "h": h, "lanes_s": took, "pages": reads, "rounds": rounds}

    def _static(self, name, eighths, k):
        index = self.arrays(name, eighths)
        tree = self.tree(name, eighths)
        leap, leap_io, probes = self._leap_io(index, k)
        lane, lane_io, rounds = self._lane_io(index, k, 5)
        tree.visits = 0
        took, a = seconds(lambda: solve_tree(tree, k, lo=1), 1)
        best = solve_leap(index, k)
        return {"set": f"{name} {eighths}/8", "n": index.n, "k": k, "leap_s": leap, "lanes_s": lane, "tree_s": took, "leap_pages": leap_io, "lanes_pages": lane_io, "tree_nodes": tree.visits, "same": a.cuts == best.cuts, "probes": probes, "rounds": rounds}

    def w5_static_by_size(self):
        """Search over each index from the full range of targets, n varied."""
        for eighths in EIGHTHS:
            yield self._static("ls", eighths, 40)
            yield self._static("ev", eighths, 1000)

    def w6_static_by_cuts(self):
        for k in (2000, 5000, 10_000):
            yield self._static("ev", 8, k)

    def w6_blocks(self):
        """The index in 16 blocks of storage, two of them held: bisection, one lane a pass, against five lanes; from the full range of targets."""
        index = X.build_cover_index(C.ev(self.spark, self.d), blocks=16)
        path = Scratch(self.spark, "w6").path()
        BlockStore.write(index, path)
        for k in (40, 1000):
            row = {"k": k}
            for name, h in (("one_lane", 1), ("five_lanes", 5), ("sixty_lanes", 60)):
                store = BlockStore(self.spark, path, cached_blocks=2)
                row[f"{name}_s"], answer = seconds(lambda store=store, k=k, h=h: solve_walk(store, k, h, bound="wide"), 1)
                row[f"{name}_loads"] = store.loads
            store = BlockStore(self.spark, path, cached_blocks=2)
            row["bracket_s"], answer = seconds(lambda store=store, k=k: solve_walk(store, k, 5), 1)
            yield row | {"bracket_loads": store.loads, "cost": answer.cost, "same": answer.cuts == solve_leap(self.arrays("ev"), k).cuts}

    def w7_index_size(self):
        for eighths in EIGHTHS:
            for name in ("ls", "ev"):
                index, tree = self.arrays(name, eighths), self.tree(name, eighths)
                cover, nodes = M.index_bytes(len(index), "cover"), M.index_bytes(tree.rows(), "tree")
                yield {"set": f"{name} {eighths}/8", "n": index.n, "intervals_bytes": 16 * index.n, "cover_bytes": cover, "tree_bytes": nodes, "ratio": nodes / cover}

    def w8_preprocessing(self):
        """Seconds from stored intervals to a written index, and to a written tree."""
        for name in ("ls", "ev"):
            for eighths in EIGHTHS:
                scratch = Scratch(self.spark, "w8")
                rows = scratch.keep(self.part(name, eighths))
                n = rows.count()
                cover, _ = seconds(lambda: scratch.keep(X.build_cover_index(rows)), 2)
                tree, _ = seconds(lambda: CountTree.build(rows), 2)
                yield {"set": f"{name} {eighths}/8", "n": n, "starts": len(self.arrays(name, eighths)), "cover_s": cover, "tree_s": tree, "sort_pages": M.sort_io(n, 1 << 24)}

    def w9_query_by_cuts(self):
        """Index given, the narrow range of targets, k varied."""
        index = self.arrays("ev")
        for k in (2000, 4000, 6000, 8000, 10_000):
            leap, leap_io, _ = self._leap_io(index, k, "tight")
            lane, lane_io, _ = self._lane_io(index, k, 5, "tight")
            tree, _ = seconds(lambda k=k: solve_tree(self.tree("ev"), k), 1)
            yield {"k": k, "leap_s": leap, "lanes_s": lane, "tree_s": tree, "leap_pages": leap_io, "lanes_pages": lane_io, "tree_by_lanes": tree / lane}

    def w10_query_by_size(self):
        """Index given, the narrow range of targets, n varied; on ls only the counts grow, on ev the index does."""
        for name, k in (("ls", 40), ("ev", 1000)):
            for eighths in EIGHTHS:
                index = self.arrays(name, eighths)
                leap, leap_io, _ = self._leap_io(index, k, "tight")
                lane, lane_io, _ = self._lane_io(index, k, 5, "tight")
                tree, _ = seconds(lambda n=name, e=eighths, k=k: solve_tree(self.tree(n, e), k), 1)
                yield {"set": f"{name} {eighths}/8", "n": index.n, "starts": len(index), "k": k, "leap_s": leap, "lanes_s": lane, "tree_s": tree, "leap_pages": leap_io, "lanes_pages": lane_io}

    def w11_updates(self):
        """Ten deletes and ten inserts until the optimum for k = 40 can be asked again: a loaded tree, blocked counts, an index built again."""
        scratch = Scratch(self.spark, "w11")
        rows = scratch.keep(C.ev(self.spark, self.d))
        ops = C._ops(self.spark, self.d)
        ops = scratch.keep(ops.where("op = -1").orderBy("s").limit(10).unionByName(ops.where("op = 1").orderBy("s").limit(10)))
        counts, tree = X.endpoint_counts(rows), CountTree.build(rows)
        stored = X.BlockedCounts.write(counts)
        tree._load()
        took = {
            "tree_s": seconds(lambda: tree.apply(ops).n, 3)[0],
            "patch_s": seconds(lambda: stored.patch(ops), 3)[0],
            "patch_and_collect_s": seconds(lambda: Arrays.of(stored.patch(ops).index()), 3)[0],
            "rebuild_s": seconds(lambda: Arrays.of(X.curves(X.compress(counts.unionByName(X.signed_endpoints(ops))))), 3)[0],
        }
        changed = tree.apply(ops)
        same = solve_tree(changed, 40).cuts == solve_leap(stored.patch(ops).index(), 40).cuts
        yield {"ops": ops.count(), **took, "tree_rows_written": changed.deltas[0].count(), "patch_rows_written": stored.patch(ops).rows_written, "index_rows": counts.count(), "same": same}

    def w12_points(self):
        """Sorted points given: leap on the counts against bisection of the points."""
        for name in ("pt", "po", "pe", "pn", "ev", "et", "oc", "lp", "ls"):
            points = C.SETS[name](self.spark, self.d)
            values = np.sort(points.select("s").toArrow().column(0).to_numpy())
            at, here = np.unique(values, return_counts=True)
            index = Arrays(at, np.cumsum(here) - here, here, np.cumsum(here) - here)
            leap, a = seconds(lambda: solve_leap(index, 40))
            bisect, b = seconds(lambda: B.solve_points_bisect(values, 40))
            yield {"set": name, "n": index.n, "leap_s": leap, "bisect_s": bisect, "ratio": bisect / leap, "same": a.cuts == b.cuts}

    def w13_balance(self):
        for name in C.SETS:
            index = self.arrays(name)
            for k in (8, 40, 200):
                a = solve_leap(index, k)
                b = M.balance(a.sizes, index.n)
                yield {"set": name, "k": k, "cuts": a.n_cuts, **b, "mean_by_max": b["mean"] / b["max"], "replication": M.replication(a.sizes, index.n)}

    def w15_shrinking(self):
        trace: list = []
        solve_lanes(self.arrays("ev"), 40, 5, bound="wide", trace=trace)
        yield from trace

    def curve_probes(self):
        """One index asked for many k: shared probes against a search each."""
        index = self.arrays("ev")
        ks = list(range(1, 200))
        asked = QueryableCuts(index)
        shared, _ = seconds(lambda: QueryableCuts(index).curve(ks), 1)
        each, answers = seconds(lambda: [solve_leap(index, k) for k in ks], 1)
        asked.curve(ks)
        yield {"ks": len(ks), "shared_s": shared, "each_s": each, "shared_probes": asked.probes, "each_probes": sum(a.probes for a in answers)}


NAMES = [n for n in vars(Workloads) if n.startswith("w") or n == "curve_probes"]


def report(spark: SparkSession, sf_dir: str, names: list[str] | None = None) -> str:
    work, out = Workloads(spark, sf_dir), []
    form = lambda v: f"{v:.6g}" if isinstance(v, float) else str(v)
    for name in names or NAMES:
        rows = list(getattr(work, name)())
        heads = list(dict.fromkeys(k for r in rows for k in r))
        out.append(f"\n### {name}\n\n{(getattr(work, name).__doc__ or '').strip()}\n")
        out.append("| " + " | ".join(heads) + " |\n|" + "-|" * len(heads))
        out += ["| " + " | ".join(form(r.get(h, "")) for h in heads) + " |" for r in rows]
    return "\n".join(out) + "\n"


def main(args: list[str]) -> None:
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    text = report(spark, args[0], args[2:] or None)
    if len(args) > 1 and args[1] != "-":
        with open(args[1], "w") as f:
            f.write(text)
    else:
        print(text)


if __name__ == "__main__":
    main(sys.argv[1:])
