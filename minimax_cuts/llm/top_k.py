"""Exact top-k inner-product search by branch and bound over ball trees.

Vectors are dealt into shards by space: to the nearest of a bounded sample of
pivots, a cell of many rows to several shards by a hash of the id.  Each shard
builds one ball tree.  A node with centre c and radius r holds no vector whose
product with q exceeds q.c + |q| r; a query descends into the child of the higher
bound first and skips a node whose bound is below the query's kth score so far.

The queries are stated in advance, so they go to the shards in blocks, sorted by
space too.  Shards' centres and radii, a few hundred bytes each, meet the blocks
first: a shard none of whose bounds reaches a kth score of the block is never sent
to it.  The search runs in waves.  Every block is searched in the shard of its
best mean score, then in the few of the highest bounds, then in all that are left; after each wave the
kth scores found so far, from whatever shards, are shared with the next.

A task holds one shard and a group of ``group_blocks`` blocks, so a shard that all
queries want is searched by many tasks.  Neither side is broadcast.

Vectors are made integers, floor(scale * x); products are exact as long as they
stay below 2**52 and else computed in 64-bit integers; beyond 2**62 it stops with an
error.

Defined cases: null vectors and vectors with null or non-finite components take
no part, nor do rows without an id; vectors of another length than the query's
are no candidates; of rows that repeat an id each is a candidate, and a query's
own id never is; a query row that repeats an id is answered by itself; equal scores go by id; queries with fewer candidates return all;
an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, lean, smallest_hashes

LEAF = 64


class BallTree:
    """Ball tree over integer vectors; nodes are slices of one reordered array."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray):
        order, self.nodes = np.arange(len(ids)), []
        exact = vectors.astype(np.float64)
        stack = [(0, len(ids), -1, 0)]
        while stack:
            low, high, parent, side = stack.pop()
            points = exact[order[low:high]]
            centre = points.mean(axis=0)
            away = ((points - centre) ** 2).sum(axis=1)
            me = len(self.nodes)
            self.nodes.append([low, high, centre, float(np.sqrt(away.max())), -1, -1])
            if parent >= 0:
                self.nodes[parent][4 + side] = me
            if high - low <= LEAF or away.max() == 0:
                continue
            first = points[away.argmax()]
            second = points[((points - first) ** 2).sum(axis=1).argmax()]
            by = (points @ (second - first)).argsort(kind="stable")
            order[low:high] = order[low:high][by]
            middle = (low + high) // 2
            stack += [(low, middle, me, 0), (middle, high, me, 1)]
        self.ids, self.vectors = ids[order], vectors[order]
        self.exact = exact[order]

    def search(self, query_ids: np.ndarray, queries: np.ndarray, k: int, floor: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Best k (score, id) of each query, padded with the smallest score; only scores of at least ``floor`` matter."""
        n, none = len(queries), np.iinfo(np.int64).min
        scores, ids = np.full((n, k), none), np.full((n, k), np.iinfo(np.int64).max)
        kth = floor.copy()
        as_float = queries.astype(np.float64)
        norms = np.sqrt((as_float**2).sum(axis=1))
        largest = float(norms.max(initial=0)) * float(np.sqrt((self.exact**2).sum(axis=1).max(initial=0)))
        if largest >= 2**62:
            raise OverflowError("inner products do not fit 64 bits; use a smaller scale")
        safe = largest < 2**52
        slack = 1e-6 + 1e-9 * largest

        def bound(node, active):
            return as_float[active] @ node[2] + norms[active] * node[3] + slack

        stack = [(0, np.arange(n), None)]
        while stack:
            at, active, bounds = stack.pop()
            node = self.nodes[at]
            if bounds is not None:
                active = active[bounds >= kth[active]]
            if not len(active):
                continue
            if node[4] < 0:
                low, high = node[0], node[1]
                if safe:
                    got = np.rint(as_float[active] @ self.exact[low:high].T).astype(np.int64)
                else:
                    got = queries[active] @ self.vectors[low:high].T
                own = self.ids[low:high] == query_ids[active][:, None]
                got, those = np.where(own, none, got), np.where(own, np.iinfo(np.int64).max, self.ids[low:high])
                worth = (got >= kth[active][:, None]).any(axis=1)
                if not worth.any():
                    continue
                active, got, those = active[worth], got[worth], those[worth]
                got, those = np.concatenate([scores[active], got], axis=1), np.concatenate([ids[active], those], axis=1)
                best = np.lexsort((those, -np.maximum(got, none + 1)), axis=1)[:, :k]
                scores[active], ids[active] = np.take_along_axis(got, best, 1), np.take_along_axis(those, best, 1)
                kth[active] = np.maximum(kth[active], scores[active][:, -1])
                continue
            left, right = bound(self.nodes[node[4]], active), bound(self.nodes[node[5]], active)
            ahead = left >= right
            # last pushed is visited first: the better child, then the other with a score that has grown since
            for near, far, mine in ((4, 5, ahead), (5, 4, ~ahead)):
                if mine.any():
                    bounds = {4: left[mine], 5: right[mine]}
                    stack += [(node[far], active[mine], bounds[far]), (node[near], active[mine], bounds[near])]
        return scores, ids


def _matrix(blobs: list[bytes], width: int) -> np.ndarray:
    return np.frombuffer(b"".join(blobs), np.int64).reshape(-1, width)


def _pack(batch_rows: int):
    """Rows of (width, part, id, vector as bytes of longs), sorted by width and part, to blocks of rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []

        def out():
            ids, vectors = np.array([r[2] for r in held], np.int64), b"".join(r[3] for r in held)
            row = (held[0][0], held[0][1], ids.tobytes(), vectors)
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array([row[0]], pa.int32()), pa.array([row[1]], pa.int64()), pa.array([row[2]], pa.binary()), pa.array([row[3]], pa.binary())], names=["width", "part", "ids", "vectors"])

        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if held and (held[0][:2] != row[:2] or len(held) >= batch_rows):
                    yield out()
                held.append(row)
        if held:
            yield out()

    return run


def _integers(scale: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, widths, vectors = [], [], []
            for vec_id, vector in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if vec_id is None or not vector.is_valid or vector.values is None:
                    continue
                values = vector.values
                if values.null_count or not len(values):
                    continue
                x = values.to_numpy(zero_copy_only=False).astype(np.float64)
                if np.isfinite(x).all():
                    ids.append(vec_id)
                    widths.append(len(x))
                    vectors.append(np.floor(scale * x).astype(np.int64).tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(widths, pa.int32()), pa.array(ids, pa.int64()), pa.array(vectors, pa.binary())], names=["width", "id", "vector"])

    return run


#: A query's key is its block's number times this and its place in the block.
PLACES = 2048
RESULT = "key long, query_id long, score long, vec_id long"
NEVER = np.iinfo(np.int64).min


def _cells(pivots: dict[int, np.ndarray]):
    """The nearest pivot of each vector, 0 where its length has none."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            widths, cells = batch.column(0).to_numpy(), np.zeros(batch.num_rows, np.int64)
            for width in np.unique(widths):
                if int(width) in pivots:
                    rows, centres = np.flatnonzero(widths == width), pivots[int(width)]
                    x = _matrix([batch.column(2)[int(i)].as_py() for i in rows], int(width)).astype(np.float64)
                    cells[rows] = ((centres**2).sum(axis=1) - 2 * x @ centres.T).argmin(axis=1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(cells), batch.column(1), batch.column(2)], names=["width", "cell", "id", "vector"])

    return run


def _balls(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Shards with their centre and radius."""
    for batch in batches:
        centres, radii = [], []
        for width, blob in zip(batch.column(0).to_pylist(), batch.column(3).to_pylist(), strict=True):
            x = _matrix([blob], width).astype(np.float64)
            centres.append(x.mean(axis=0).tobytes())
            radii.append(float(np.sqrt(((x - x.mean(axis=0)) ** 2).sum(axis=1).max())))
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(centres, pa.binary()), pa.array(radii)], names=["width", "shard", "ids", "vectors", "centre", "radius"])


def _bounds(best_only: bool):
    """Shards that may hold an answer of a block, with the largest bound; or, of each row of shards, that of the best mean score."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for width, block, queries, floors, balls in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                q = _matrix([queries], width).astype(np.float64)
                centres = np.frombuffer(b"".join(b["centre"] for b in balls), np.float64).reshape(-1, width)
                score = q @ centres.T
                reach = score + np.sqrt((q**2).sum(axis=1))[:, None] * np.array([b["radius"] for b in balls])
                reach += 1e-6 + 1e-9 * np.abs(reach)
                shards, most = np.array([b["shard"] for b in balls], np.int64), reach.max(axis=0)
                if best_only:
                    most = score.mean(axis=0)
                    chosen = np.array([most.argmax()])
                else:
                    floor = np.frombuffer(floors, np.int64) if floors else np.full(len(q), NEVER)
                    chosen = np.flatnonzero((reach >= floor[:, None]).any(axis=0))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(chosen), block)), pa.array(shards[chosen]), pa.array(most[chosen])], names=["block", "shard", "bound"])

    return run


def _search(k: int):
    """Rows sorted by shard, group and tag: a shard's vectors (tag 0), then the blocks of queries that want it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree = None
        for batch in batches:
            for tag, width, block, ids, vectors, floors in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if tag == 0:
                    tree = BallTree(np.frombuffer(ids, np.int64), _matrix([vectors], width))
                    continue
                qid = np.frombuffer(ids, np.int64)
                floor = np.frombuffer(floors, np.int64) if floors else np.full(len(qid), NEVER)
                scores, found = tree.search(qid, _matrix([vectors], width), k, floor)
                row, col = np.nonzero(found != np.iinfo(np.int64).max)
                yield pa.RecordBatch.from_arrays([pa.array(block * PLACES + row), pa.array(qid[row]), pa.array(scores[row, col]), pa.array(found[row, col])], names=["key", "query_id", "score", "vec_id"])

    return run


def _with_floors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Blocks of queries with the kth scores found so far, as bytes in the block's order."""
    for batch in batches:
        floors = []
        for ids, pairs in zip(batch.column(2).to_pylist(), batch.column(4).to_pylist(), strict=True):
            floor = np.full(len(ids) // 8, NEVER)
            for p in pairs or ():
                floor[p["place"]] = p["kth"]
            floors.append(floor.tobytes())
        yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(4)), pa.array(floors, pa.binary())], names=["width", "block", "ids", "vectors", "floors"])


class Search:
    """Shards, their balls and the blocks of queries of one search, as tables in the shared folder."""

    def __init__(self, vectors: DataFrame, is_query: Column, k: int, id_col: str, vector_col: str, scale: float, shard_rows: int, query_rows: int, max_pivots: int, group_blocks: int):
        if query_rows > PLACES:
            raise ValueError(f"query_rows must be {PLACES} or less")
        self.k, self.group_blocks, self.scratch = k, group_blocks, Scratch(vectors.sparkSession, "topk")
        keep = self.scratch.keep
        rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("vector")).mapInArrow(lean(_integers(scale)), "width int, id long, vector binary")
        rows = keep(rows)
        n = rows.count()
        sample = smallest_hashes(rows, "id", min(max_pivots, -(-n // shard_rows)), n).collect()
        pivots = {w: _matrix([bytes(r.vector) for r in sample if r.width == w], w).astype(np.float64) for w in {r.width for r in sample}}
        rows = keep(rows.mapInArrow(lean(_cells(pivots)), "width int, cell long, id long, vector binary"))
        # a row per vector length and pivot
        sizes = rows.groupBy("width", "cell").agg(F.ceil(F.count(F.lit(1)) / shard_rows).cast("long").alias("parts"))
        dealt = rows.join(sizes, ["width", "cell"]).select("width", (F.col("cell") * (1 << 40) + F.pmod(F.xxhash64("id"), F.col("parts"))).alias("part"), "id", "vector")
        schema = "width int, part long, ids binary, vectors binary"
        packed = dealt.repartition("width", "part").sortWithinPartitions("width", "part").mapInArrow(lean(_pack(2 * shard_rows)), schema)
        # a part may come in several rows, each a shard of its own; the number is one that the written table holds
        numbered = packed.select("width", F.monotonically_increasing_id().alias("shard"), "ids", "vectors")
        self.shards = keep(numbered.mapInArrow(lean(_balls), "width int, shard long, ids binary, vectors binary, centre binary, radius double"))
        self.balls = self.shards.select("width", "shard", "centre", "radius")
        self.n_shards = self.balls.count()
        asked = rows.select("width", "cell", F.col("id").alias(id_col), "vector").where(is_query).select("width", "cell", F.col(id_col).alias("id"), "vector")
        ordered = asked.repartitionByRange("width", "cell", F.xxhash64("id")).sortWithinPartitions("width", "cell")
        blocks = ordered.select("width", F.lit(0).cast("long").alias("part"), "id", "vector").mapInArrow(lean(_pack(query_rows)), schema)
        self.blocks = keep(blocks.select("width", F.monotonically_increasing_id().alias("block"), "ids", "vectors").withColumn("floors", F.lit(None).cast("binary")))

    def pairs(self, blocks: DataFrame, best_only: bool, row_shards: int = 1024) -> DataFrame:
        """``block, shard, bound``: the blocks against the balls of all shards, so many at a time."""
        part = F.floor(F.pmod(F.xxhash64("shard"), F.lit(1 << 30)) * self.n_shards / (row_shards * (1 << 30)))
        balls = self.balls.groupBy(F.col("width").alias("w"), part.alias("p")).agg(F.collect_list(F.struct("shard", "centre", "radius")).alias("balls"))
        met = blocks.join(balls, F.col("width") == F.col("w")).select("width", "block", "vectors", "floors", "balls").repartition("block")
        return met.mapInArrow(lean(_bounds(best_only)), "block long, shard long, bound double")

    def run(self, pairs: DataFrame, blocks: DataFrame) -> DataFrame:
        """What the blocks find in the shards they are paired with."""
        pairs = pairs.select("shard", "block", F.pmod(F.xxhash64("block"), F.lit(1 << 30)).alias("h"))
        groups = F.floor(F.col("h") * F.greatest(F.lit(1), F.lit(self.blocks.count()) / self.group_blocks) / (1 << 30))
        pairs = pairs.select("shard", "block", groups.cast("long").alias("part"))
        wanted = pairs.select("shard", "part").distinct()
        trees = self.shards.drop("centre", "radius").join(wanted, "shard").select("shard", "part", F.lit(0).alias("tag"), "width", F.lit(0).cast("long").alias("block"), "ids", "vectors", F.lit(None).cast("binary").alias("floors"))
        queries = blocks.join(pairs, "block").select("shard", "part", F.lit(1).alias("tag"), "width", "block", "ids", "vectors", "floors")
        both = trees.unionByName(queries).repartition("shard", "part").sortWithinPartitions("shard", "part", "tag")
        return self.scratch.keep(both.select("tag", "width", "block", "ids", "vectors", "floors").mapInArrow(lean(_search(self.k)), RESULT))

    def best(self, found: DataFrame) -> DataFrame:
        order = Window.partitionBy("key").orderBy(F.col("score").desc(), "vec_id")
        return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= self.k)

    def informed(self, found: DataFrame) -> DataFrame:
        """The blocks with the kth scores of what was found."""
        kth = self.best(found).where(F.col("rank") == self.k).select(F.floor(F.col("key") / PLACES).alias("block"), F.struct((F.col("key") % PLACES).alias("place"), F.col("score").alias("kth")).alias("p"))
        pairs = kth.groupBy("block").agg(F.collect_list("p").alias("pairs"))
        joined = self.blocks.join(pairs, "block", "left").select("width", "block", "ids", "vectors", "pairs")
        return self.scratch.keep(joined.mapInArrow(lean(_with_floors), "width int, block long, ids binary, vectors binary, floors binary"))

    def waves(self, next_shards: int = 4) -> tuple[DataFrame, list[DataFrame]]:
        """All that was found, and the pairs that were searched in each wave."""
        first = self.pairs(self.blocks, best_only=True).groupBy("block").agg(F.max_by("shard", "bound").alias("shard"))
        searched = [self.scratch.keep(first.select("block", "shard"))]
        found = self.run(searched[0], self.blocks)
        for wave in (1, 2):
            if self.n_shards <= (1, 1 + next_shards)[wave - 1]:
                break  # no pair of a block and a shard is left
            blocks = self.informed(found)
            left = self.pairs(blocks, best_only=False)
            for done in searched:
                left = left.join(done, ["block", "shard"], "left_anti")
            if wave == 1:
                place = F.row_number().over(Window.partitionBy("block").orderBy(F.col("bound").desc(), "shard"))
                left = left.withColumn("place", place).where(F.col("place") <= next_shards)
            searched.append(self.scratch.keep(left.select("block", "shard")))
            found = found.unionByName(self.run(searched[-1], blocks))
        return found, searched


def top_k(
    vectors: DataFrame, is_query: Column, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", scale: float = 256.0,
    shard_rows: int = 8192, query_rows: int = 1024, max_pivots: int = 256, group_blocks: int = 16,
) -> DataFrame:
    """``query_id, rank, vec_id, score``: each query's k best other rows.  ``is_query`` is a predicate over ``id_col``.

    At most ``max_pivots`` vectors, a sample by hash, come to the driver; they decide where rows go, not what is found.
    """
    search = Search(vectors, is_query, k, id_col, vector_col, scale, shard_rows, query_rows, max_pivots, group_blocks)
    found, _ = search.waves()
    return search.best(found).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
