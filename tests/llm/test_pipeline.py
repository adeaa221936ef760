"""Each stage against a plain form of it, on what the stage before it kept."""

from collections import Counter, defaultdict

import pytest
from test_dedup_mix_pack import check_pieces, targets_by_rounds
from test_simhash import similar_by_pairs

import __spark_entry__
import corpus_pipeline
from minimax_cuts.llm.common import Scratch
from minimax_cuts.llm.toxicity import train

SF = "/root/testdata/sf0.01"
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


@pytest.fixture(scope="module")
def stages(spark):
    """Input and output of every stage."""
    docs, out, scratch = spark.read.parquet(f"{SF}/documents.parquet"), {}, Scratch(spark, "test")
    for name, stage in corpus_pipeline.STAGES:
        after = scratch.keep(stage(spark, docs, SF))
        out[name] = (docs, after)
        docs = after
    return out


def texts(df):
    return {r.doc_id: r.text for r in df.collect()}


def test_order_and_columns(stages):
    assert list(stages) == ["toxicity", "exact_dedup", "near_dedup", "source_mix", "cost_packing"]
    for name in list(stages)[:-1]:
        assert stages[name][1].columns == COLUMNS


def test_toxicity(spark, stages):
    before, after = stages["toxicity"]
    grammar = train(before, spark.read.parquet(f"{SF}/labels.parquet"))
    assert texts(after) == {i: t for i, t in texts(before).items() if grammar.score(t) < 0.5}
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    kept, clean = set(texts(after)), [i for i, y in labels.items() if y == 0]
    assert sum(i in kept for i in clean) >= 0.98 * len(clean)
    assert sum(i in kept for i, y in labels.items() if y == 1) <= 0.5 * sum(labels.values())


def test_exact_dedup(stages):
    before, after = stages["exact_dedup"]
    first = {}
    for i, t in sorted(texts(before).items()):
        first.setdefault(t, i)
    assert texts(after) == {i: t for t, i in first.items()}


def test_near_dedup(stages):
    before, after = texts(stages["near_dedup"][0]), texts(stages["near_dedup"][1])
    classes, _ = similar_by_pairs(sorted(before.items()))
    assert after == {i: before[i] for i in set(classes.values())}


def test_source_mix(stages):
    before, after = stages["source_mix"]
    size, of = {}, {}
    for r in before.collect():
        size[r.doc_id], of[r.doc_id] = len(r.text.encode().split()), r.source
    sizes = defaultdict(int)
    for i, n in size.items():
        sizes[of[i]] += n
    target, taken, each = targets_by_rounds(sizes), defaultdict(int), Counter()
    old = texts(before)
    for r in after.collect():
        words = r.text.encode().split()
        taken[r.source] += len(words)
        each[r.doc_id] += len(words)
        assert r.text == old[r.doc_id] or words == old[r.doc_id].encode().split()[: len(words)]
    assert all(abs(taken[s] - target[s]) <= 24 for s in sizes) and all(n <= 2 * size[i] for i, n in each.items())


def test_cost_packing(stages):
    before, after = stages["cost_packing"]
    once = before.groupBy("doc_id").count().where("count = 1").select("doc_id")
    single = {r.doc_id: r.text for r in before.join(once, "doc_id").collect()}
    pieces = after.collect()
    wanted = [p for p in pieces if p.doc_id in single]
    assert sum(p.length for p in pieces if p.start == 0) and {p.doc_id for p in pieces} == set(texts(before))
    by_sequence = defaultdict(int)
    for p in pieces:
        by_sequence[p.sequence_id] += p.length
    assert max(by_sequence.values()) <= 1024 and sum(by_sequence.values()) >= 0.98 * 1024 * len(by_sequence) - 1024

    class Piece:
        def __init__(self, p, n):
            self.__dict__.update(p.asDict())
            self.sequence_id, self.offset = n, 0

    check_pieces([Piece(p, n) for n, p in enumerate(wanted)], single)


def test_run_equals_stages(spark, stages):
    name = corpus_pipeline.STAGES[-1][0]
    want = stages[name][1]
    got = __spark_entry__.queries()["pipeline"](spark, SF)
    digest = ["doc_id", "doc_tokens"]
    assert sorted(map(tuple, got.select(*digest).distinct().collect())) == sorted(map(tuple, want.select(*digest).distinct().collect()))
    assert corpus_pipeline.ORACLE_SQL is None
