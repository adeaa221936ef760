import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from minimax_cuts.llm.top_k import BallTree, Search, top_k


def brute(rows, is_query, k):
    usable = [(i, [math.floor(256 * x) for x in v]) for i, v in rows if i is not None and v and all(x is not None and math.isfinite(x) for x in v)]
    out = []
    for q, v in usable:
        if is_query(q):
            scored = sorted((-sum(a * b for a, b in zip(v, w)), i) for i, w in usable if i != q and len(w) == len(v))[:k]
            out += [(q, rank, i, -s) for rank, (s, i) in enumerate(scored, 1)]
    return sorted(out)


@pytest.mark.parametrize(("shard_rows", "query_rows"), [(8192, 1024), (40, 3)])
def test_equals_brute_force(spark, shard_rows, query_rows):
    r = random.Random(4)
    rows = [(i, [round(r.gauss(0, 1), 2) for _ in range(6)]) for i in range(300)]
    rows += [(1000 + i, rows[i % 7][1]) for i in range(60)]  # ties
    rows += [(20, [0.5] * 6), (20, [-0.5] * 6)]  # queries of one id
    rows += [(2000, None), (2010, []), (2020, [1.0, None, 1.0, 1.0, 1.0, 1.0]), (2030, [float("nan")] * 6), (2040, [float("inf")] * 6), (None, [1.0] * 6), (2050, [1.0, 2.0]), (2051, [0.5, 0.5]), (2060, [3.0])]
    vectors = spark.createDataFrame([(i, v, 1) for i, v in rows], "vec_id long, embedding array<double>, score int")
    out = top_k(vectors, F.col("vec_id") % 10 == 0, 5, shard_rows=shard_rows, query_rows=query_rows)
    assert sorted(map(tuple, out.collect())) == brute(rows, lambda i: i % 10 == 0, 5)


def test_empty(spark):
    vectors = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert top_k(vectors, F.lit(True)).collect() == []


def test_tree_skips_nodes_and_large_products_are_exact():
    rng = np.random.default_rng(0)
    centres = rng.integers(-10_000, 10_000, (20, 16))
    vectors = np.concatenate([c + rng.integers(-50, 50, (200, 16)) for c in centres])
    tree = BallTree(np.arange(len(vectors)), vectors)
    scores, ids = tree.search(np.array([-1]), vectors[:1], 5, np.array([np.iinfo(np.int64).min]))
    want = sorted(zip(-(vectors @ vectors[0]), range(len(vectors))))[:5]
    assert [(-int(s), int(i)) for s, i in zip(scores[0], ids[0])] == [(int(s), i) for s, i in want]
    huge = vectors * 20_001
    scores, _ = BallTree(np.arange(len(huge)), huge).search(np.array([-1]), huge[:1], 1, np.array([np.iinfo(np.int64).min]))
    assert int(scores[0, 0]) == max(int(sum(int(a) * int(b) for a, b in zip(huge[0], v))) for v in huge)


def test_shards_by_space_are_pruned_and_waves_share_scores(spark):
    """No wave is one task; shards whose ball cannot reach a block's kth scores are never sent to it."""
    rng = np.random.default_rng(3)
    centres = rng.normal(0, 1, (12, 16))
    centres *= 8 / np.linalg.norm(centres, axis=1)[:, None]
    rows = [(i, (centres[i % 12] + rng.normal(0, 0.05, 16)).tolist()) for i in range(2400)]
    vectors = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    search = Search(vectors, F.col("vec_id") % 50 == 0, 5, "vec_id", "embedding", 256.0, 100, 8, 256, 2)
    found, searched = search.waves()
    got = sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in search.best(found).collect())
    assert got == brute(rows, lambda i: i % 50 == 0, 5)
    shards, blocks = search.shards.count(), search.blocks.count()
    assert shards >= 24 and blocks >= 6 and searched[0].count() == blocks
    assert searched[0].select("shard").distinct().count() > 1, "blocks start in shards of their own"
    pairs = [(r.block, r.shard) for s in searched for r in s.collect()]
    assert len(pairs) == len(set(pairs)) < 0.8 * shards * blocks
    plan = search.run(searched[0], search.blocks)._jdf.queryExecution().executedPlan().toString()
    assert "SinglePartition" not in plan
