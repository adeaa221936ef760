import hashlib
import random
import zlib
from collections import Counter, defaultdict
from fractions import Fraction

import numpy as np
from minimax_cuts import _tokenizer_assets
import pyarrow.parquet as pq
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from minimax_cuts.llm.common import Scratch
from minimax_cuts.llm.exact_dedup import copy_classes, drop_copies
from minimax_cuts.llm.mixing import _dealt, apportion, mix, mixed_texts, shard_quotas, source_targets
from minimax_cuts.llm.packing import Encoder, balance, pack, sequences_for

SF = "/root/testdata/sf0.001"
BPE = _tokenizer_assets.path("byte_bpe_50k.json")
ROWS = [(1, None, "a"), (2, "", None), (3, "x y", "a"), (4, "x y", "b"), (4, "x y", "b"), (None, "x y", "c"), (None, "alone", None), (5, " \t", "d"), (6, "w " * 50000, "a"), (7, "X y", "d")]
SCHEMA = "doc_id long, text string, source string, size int, kept string, lang string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, s, 1, "k", None, 0) for i, t, s in ROWS], SCHEMA)


@pytest.mark.parametrize("keep", ["min", "max"])
def test_copy_classes(spark, docs, keep):
    groups = defaultdict(list)
    for i, t, _ in ROWS:
        groups[t or ""].append(i)
    pick = {t: {"min": min, "max": max}[keep]([i for i in ids if i is not None], default=None) for t, ids in groups.items()}
    want = sorted([(i, pick[t or ""], len(groups[t or ""])) for i, t, _ in ROWS], key=str)
    got = copy_classes(docs, keep=keep).collect()
    assert sorted([(r.doc_id, r.keep_id, r.group_size) for r in got], key=str) == want
    sha = {hashlib.sha256(t.encode()).hexdigest(): t for t in groups}
    assert Counter(sha[r.text_sha256] for r in got if r.kept) == Counter(list(groups))
    assert all(r.doc_id == r.keep_id for r in got if r.kept)
    assert copy_classes(docs.limit(0)).collect() == []
    left = drop_copies(docs, keep=keep)
    assert left.columns == docs.columns
    assert Counter((r.doc_id, r.text or "") for r in left.collect()) == Counter((pick[t], t) for t in groups)


def test_copies_go_by_row_not_by_id(spark):
    rows = [(1, "x"), (2, "x"), (2, "only here"), (2, "only here"), (3, "y"), (3, "y"), (None, "x"), (None, "z"), (None, "z")]
    docs = spark.createDataFrame([(i, t, f"e{n}") for n, (i, t) in enumerate(rows)], "doc_id long, text string, __n string")
    left = Counter((r.doc_id, r.text) for r in drop_copies(docs).collect())
    assert left == Counter([(1, "x"), (2, "only here"), (3, "y"), (None, "z")])
    many = spark.range(20_000).select(F.lit(7).cast("long").alias("doc_id"), F.lit("same").alias("text"))
    assert drop_copies(many).count() == 1 and copy_classes(many).where("kept").count() == 1


def targets_by_rounds(sizes, share=Fraction(3, 2)):
    """Reshares what is over a source's ceiling until none is above."""
    names = sorted([s for s in sizes if s is not None]) + ([None] if None in sizes else [])
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    full, total = set(), share * sum(sizes.values())
    while True:
        rest = total - sum(2 * sizes[s] for s in full)
        open_ = sum(weight[s] for s in names if s not in full)
        target = {s: Fraction(2 * sizes[s]) if s in full else rest * weight[s] / open_ for s in names}
        over = {s for s in names if s not in full and target[s] > 2 * sizes[s]}
        if not over:
            return target
        full |= over


def test_mix_targets_and_words(spark):
    table = pq.read_table(f"{SF}/documents.parquet").to_pylist()
    sizes, rows = defaultdict(int), {}
    for r in table:
        sizes[r["source"]] += len(r["text"].encode().split())
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = mix(docs).join(docs.select("doc_id", "source"), "doc_id").collect()
    target, taken = targets_by_rounds(sizes), defaultdict(int)
    for r in out:
        rows[r.doc_id] = r.taken
        assert abs(r.target - target[r.source]) < 1e-6 and r.source_size == sizes[r.source] and 0 <= r.taken <= 2 * r.size
        taken[r.source] += r.taken
    assert all(abs(taken[s] - target[s]) <= 24 for s in sizes)
    assert {r.doc_id: r.taken for r in mix(docs.repartition(7)).collect()} == rows
    copies = mixed_texts(docs)
    words = {r.doc_id: r.n for r in copies.selectExpr("doc_id", "regexp_count(text, '[^\\\\x20\\\\x09-\\\\x0D]+') n").groupBy("doc_id").agg({"n": "sum"}).toDF("doc_id", "n").collect()}
    assert sorted(map(tuple, mixed_texts(docs, max_broadcast=1, max_broadcast_rings=1).collect())) == sorted(map(tuple, copies.collect()))
    assert copies.columns == docs.columns and words == {i: t for i, t in rows.items() if t}


def highest_quotients(weights, house):
    """A seat at a time to the party of the highest w / (2 seats + 1), ties to the first."""
    seats = [0] * len(weights)
    for _ in range(house if any(weights) else 0):
        best = max(range(len(weights)), key=lambda i: (Fraction(weights[i], 2 * seats[i] + 1), -i))
        seats[best] += 1
    return seats


def test_apportionment_equals_highest_quotients(spark):
    r, rows, want = random.Random(5), [], []
    for g in range(150):
        weights = [r.choice([0, 1, 1, 3, 10, r.randrange(1000), r.randrange(10**6)]) for _ in range(r.randrange(1, 30))]
        house = r.choice([0, 1, r.randrange(40), r.randrange(2000)])
        rows += [(g, i, w, house) for i, w in enumerate(weights)]
        want += [(g, i, n) for i, n in enumerate(highest_quotients(weights, house))]
    cells = spark.createDataFrame(rows, "g int, i int, w long, h long")
    got = apportion(cells, ["g"], ["i"], "w", "h", "n").select("g", "i", "n").collect()
    assert sorted(map(tuple, got)) == want


def test_mix_quotas(spark):
    """Each level hands out just what it was given; a hot source and rows without ids spread over its shards."""
    rows = [(None if i % 3 else i, f"t{i} " + "w " * (i % 40), "hot" if i % 4 else f"s{i % 5}") for i in range(6000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    options = {"shard_words": 512, "group_shards": 16}
    out = mix(docs, **options).join(docs.select("doc_id", "source"), "doc_id").groupBy("source").count().count()
    assert out > 1
    sizes = docs.select("doc_id", "source", F.regexp_count("text", F.lit(r"[^\x20]+")).cast("long").alias("size"), F.md5(F.concat_ws(":", F.lit("mix-1"), F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), F.md5("text"))).alias("__digest"))
    targets = source_targets(sizes).withColumnRenamed("source", "__source").cache()
    quotas = shard_quotas(_dealt(sizes, targets, 512), targets, 2, 16, 16, Scratch(spark, "t")).collect()
    figures = {t["__source"]: t for t in targets.collect()}
    names = sorted(s for s, t in figures.items() if not t.full)
    house = figures[names[0]].house
    assert house == int(sum(Fraction(figures[s].target).limit_denominator(10**6) for s in names) / 16)
    seats = dict(zip(names, highest_quotients([Fraction(figures[s].target) for s in names], house), strict=True))
    taken, rings = defaultdict(int), Counter()
    for q in quotas:
        taken[q["__ring_source"]] += q["__quota"]
        rings[q["__ring_source"]] += 1
    assert {s: taken[s] for s in names} == {s: 16 * n for s, n in seats.items()}
    assert all(taken[s] == 2 * t.source_size for s, t in figures.items() if t.full)
    assert rings["hot"] > 50 and max(q["__ring"] for q in quotas) < 1200


def test_mix_defined_cases(spark, docs):
    out = mix(docs).collect()
    assert len(out) == len(ROWS) and all(r.taken <= 2 * r.size for r in out)
    by = {r.doc_id: r for r in out if r.doc_id in (1, 2, 5)}
    assert all(r.size == 0 == r.taken for r in by.values())
    assert mix(docs.limit(0)).collect() == [] and mix(docs.where("doc_id = 2")).first().target == 0.0
    assert mix(docs, max_broadcast=1).exceptAll(mix(docs)).count() == 0


def check_pieces(pieces, texts, capacity=1024):
    """All ids of all documents, once each; sequences without gaps."""
    tokenizer = Tokenizer.from_file(BPE)
    ids = {d: np.array(tokenizer.encode(t, add_special_tokens=False).ids + [0], "<u4") for d, t in texts.items()}
    of_doc, of_sequence = defaultdict(list), defaultdict(list)
    for p in pieces:
        of_doc[p.doc_id].append((p.start, p.length))
        of_sequence[p.sequence_id].append((p.offset, p.length))
        assert p.doc_tokens == len(ids[p.doc_id]) and p.length > 0
        assert p.ids_crc32 == zlib.crc32(ids[p.doc_id][p.start : p.start + p.length].tobytes())
    for d, parts in of_doc.items():
        at = 0
        for start, length in sorted(parts):
            assert start == at
            at += length
        assert at == len(ids[d])
    for parts in of_sequence.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    assert set(of_doc) == set(texts)
    return sum(map(len, ids.values())), len(of_sequence)


def test_pack_table(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    tokens, sequences = check_pieces(pack(docs, BPE).collect(), {r.doc_id: r.text for r in docs.collect()})
    assert tokens <= sequences * 1024 <= 1.01 * tokens + 1024


def test_pack_defined_cases(spark, docs):
    rows = pack(docs, BPE, block_docs=3).collect()
    single = [r for r in rows if r.doc_id in (1, 2, 3, 5, 6, 7)]
    texts = {i: t or "" for i, t, _ in ROWS if i in (1, 2, 3, 5, 6, 7)}
    ids = Encoder(BPE)
    for i, t in texts.items():
        assert sum(r.length for r in single if r.doc_id == i) == len(ids.ids(t))
    assert sum(r.doc_id is None for r in rows) == 2 and pack(docs.limit(0), BPE).collect() == []


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet=st.one_of(st.characters(exclude_categories=["Cs"]), st.sampled_from("aé 'st\n\t12  .<|endoftext|>")), max_size=60))
def test_encoder_equals_tokenizer(text):
    encoder = test_encoder_equals_tokenizer.__dict__.setdefault("encoder", Encoder(BPE))
    assert encoder.ids(text).tolist() == [*encoder.whole.encode(text, add_special_tokens=False).ids, 0]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 63), max_size=80), st.sampled_from([0.0, 0.05]))
def test_balance_places_all(lengths, slack):
    placed = balance(np.array(lengths, np.int64), 64, 1.0, 0.01, slack)
    assert sum(n for _, _, n, _, _ in placed) == sum(lengths)
    load = Counter()
    for _, _, n, sequence, offset in sorted(placed, key=lambda p: (p[3], p[4])):
        assert offset == load[sequence]
        load[sequence] += n
    assert all(v <= 64 for v in load.values()) and len(load) <= sequences_for(sum(lengths), 64, slack)


def test_balance_evens_cost():
    r = random.Random(1)
    lengths = np.array([r.randint(1, 1023) for _ in range(2000)])
    cost = Counter()
    for _, _, n, sequence, _ in balance(lengths, 1024, 1.0, 1 / 1024, 0.01):
        cost[sequence] += n + n * n / 1024
    values = list(cost.values())
    assert np.std(values) < 0.12 * np.mean(values)


def test_mixed_texts_defined_cases(spark, docs):
    out = mixed_texts(docs)
    assert out.columns == docs.columns
    words = lambda r: len((r.text or "").encode().split())
    assert {r.doc_id for r in out.collect() if not words(r)} == {1, 2, 5}
    assert all(r.n_chars in (0, len(r.text)) for r in out.collect() if r.text)
    assert mixed_texts(docs.limit(0)).collect() == []
