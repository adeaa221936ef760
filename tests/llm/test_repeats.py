import hashlib
import random
from collections import defaultdict

import numpy as np
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from minimax_cuts.llm import repeats
from minimax_cuts.llm.common import Scratch
from minimax_cuts.llm.queries import op9_repeated_windows
from minimax_cuts.llm.repeats import radix_groups, remove_repeats, repeated_spans

SF = "/root/testdata/sf0.001"


def brute(rows, depth=100):
    """From (id, text): the windows seen before, byte by byte."""
    seen, out = set(), []
    rows = sorted(rows, key=lambda r: (r[0] is None, r[0] or 0, (r[1] or "").encode()))
    for doc, text in rows:
        data = (text or "").encode()
        gone = bytearray(len(data))
        for i in range(len(data) - depth + 1):
            window = data[i : i + depth]
            if window in seen:
                gone[i : i + depth] = b"\1" * depth
            seen.add(window)
        spans = sum(1 for i, g in enumerate(gone) if g and (i == 0 or not gone[i - 1]))
        kept = bytes(b for b, g in zip(data, gone) if not g)
        out.append((doc, len(data), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def run(spark, rows, **options):
    docs = spark.createDataFrame([(d, t, "x", 1) for d, t in rows], "doc_id long, text string, spans string, doc long")
    out = remove_repeats(docs.repartition(3), **options).drop("kept").collect()
    return sorted(map(tuple, out), key=str)


def test_table_equals_brute_force(spark):
    rows = [tuple(r.values()) for r in pq.read_table(f"{SF}/documents.parquet", columns=["doc_id", "text"]).to_pylist()]
    out = sorted(map(tuple, op9_repeated_windows(spark, SF).collect()), key=str)
    assert out == brute(rows)


@pytest.mark.parametrize("seed", range(3))
def test_shared_passages(spark, seed):
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdeé") for _ in range(r.randint(1, 7)))
    passages = [" ".join(word() for _ in range(r.randint(5, 60))) for _ in range(12)]
    rows = []
    for i in range(150):
        parts = [r.choice(passages) if r.random() < 0.4 else " ".join(word() for _ in range(r.randint(1, 30))) for _ in range(r.randint(1, 6))]
        text = " ".join(parts)
        rows.append((i, text[r.randint(0, 9) :]))
    assert run(spark, rows) == brute(rows)


def test_frequent_passage(spark, monkeypatch):
    """One passage in every text, with other neighbours: groups that are dealt out."""
    r = random.Random(5)
    passage = "".join(r.choice("abcdefgh ") for _ in range(240))
    noise = lambda n: "".join(r.choice("ijklmnop ") for _ in range(n))
    rows = [(i, noise(r.randint(0, 150)) + passage[: r.randint(150, 240)] + noise(r.randint(0, 150))) for i in range(700)]
    expected = brute(rows)
    assert run(spark, rows) == expected
    monkeypatch.setattr(repeats, "FREQUENT", 20)
    assert run(spark, rows) == expected
    monkeypatch.setattr(repeats, "FREQUENT_IN_BLOCK", 1000)
    assert run(spark, rows) == expected


@pytest.mark.parametrize("depth", [64, 65, 100])
def test_radix_passes_equal_sorting(depth):
    r = random.Random(depth)
    data = bytes(r.choice(b"ab") if r.random() < 0.01 else 97 for _ in range(3000)) + b"\0" * 8
    at = np.array(sorted(r.sample(range(3000 - depth), 1500)))
    group = np.array([r.randrange(3) for _ in at])
    left, groups = radix_groups(np.frombuffer(data, np.uint8), at, group, depth)
    same = defaultdict(set)
    for i, (a, g) in enumerate(zip(at, group, strict=True)):
        same[g, data[a : a + depth]].add(i)
    got = defaultdict(set)
    for i, g in zip(left.tolist(), groups.tolist(), strict=True):
        got[g].add(i)
    assert sorted(map(sorted, got.values())) == sorted(sorted(x) for x in same.values() if len(x) > 1)


def test_seed_does_not_matter(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select(F.col("doc_id").alias("doc"), "text")
    covered = []
    for seed in (1, 2):
        spans = repeated_spans(docs, Scratch(spark, "t"), seed=seed).collect()
        covered.append({(s.doc, i) for s in spans for i in range(s.start, s.stop)})
    assert covered[0] == covered[1] != set()


def test_defined_cases(spark):
    long = "ab" * 3000 + "".join(chr(97 + i * 7 % 26) for i in range(500))
    rows = [(1, None), (2, ""), (3, "x" * 99), (4, "x" * 99), (5, "y" * 100), (6, "y" * 101), (7, long), (8, long), (None, long), (9, "z" * 400), (9, "z" * 150), (9, "z" * 150), (10, "é" * 80), (11, "a" + "é" * 80)]
    assert run(spark, rows) == brute(rows)
    assert run(spark, []) == []
