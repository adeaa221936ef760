import random
from collections import Counter

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq

from minimax_cuts.llm import simhash
from minimax_cuts.llm.queries import op6_simhash
from minimax_cuts.llm.simhash import BITS, Scratch, _folded, _parities, _shared_keys, _wide_parities, components, covering_masks, drop_near_duplicates, drop_similar, fingerprint, links_within, near_duplicates, similar_classes

SF = "/root/testdata/sf0.001"


def brute(rows, words=3, radius=3):
    prints = [(d, fingerprint(t or "", words)) for d, t in rows]
    parent = list(range(len(rows)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if (prints[i][1] ^ prints[j][1]).bit_count() <= radius:
                parent[root(i)] = root(j)
    least = {}
    for i, (d, _) in enumerate(prints):
        if d is not None:
            least[root(i)] = min(least.get(root(i), d), d)
    return sorted([(d, f"{p:016x}", least.get(root(i))) for i, (d, p) in enumerate(prints)], key=str)


def slow_fingerprint(text, words=3):
    import re

    import xxhash

    token = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text))
    shingles = [" ".join(token[i : i + words]) for i in range(len(token) - words + 1)] or ([" ".join(token)] if token else [])
    hashes = [xxhash.xxh64(s.encode(), seed=42).intdigest() for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_table_equals_brute_force(spark):
    rows = [tuple(r.values()) for r in pq.read_table(f"{SF}/documents.parquet", columns=["doc_id", "text"]).to_pylist()]
    assert all(fingerprint(t) == slow_fingerprint(t) for _, t in rows)
    assert sorted(map(tuple, op6_simhash(spark, SF).collect()), key=str) == brute(rows)


def test_every_pair_within_the_radius_shares_a_key():
    r = random.Random(1)
    for radius in (1, 2, 3, 5):
        masks = covering_masks(radius)
        assert len(masks) == 2 ** (radius + 1) - 1
        for _ in range(3000):
            x = sum(1 << i for i in r.sample(range(BITS), radius))
            assert any(x & m == 0 for m in masks)


def test_large_bucket_loses_no_link(spark):
    r = random.Random(2)
    centre = r.getrandbits(63)
    values = sorted({centre ^ sum(1 << b for b in r.sample(range(63), r.randint(0, 4))) for _ in range(400)} | {r.getrandbits(63) for _ in range(300)})
    distinct = spark.createDataFrame([(v,) for v in values], "fp long")
    scratch = Scratch(spark, "test")
    for block in (2048, 8):
        stars = {n: root for n, root in components(scratch.keep(links_within(distinct, 3, block)), scratch).collect()}
        got = {v: stars.get(v, v) for v in values}
        label = {v: v for v in values}
        changed = True
        while changed:
            changed = False
            for a in values:
                for b in values:
                    if label[b] < label[a] and (a ^ b).bit_count() <= 3:
                        label[a], changed = label[b], True
        assert got == label


def test_chain_settles(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(100, 101), (7, 7)], "a long, b long")
    got = dict(components(links, Scratch(spark, "test")).collect())
    assert got == {i: 0 for i in range(61)} | {100: 100, 101: 100}


def test_defined_cases(spark):
    rows = [(1, None), (2, ""), (3, " \t\n"), (4, "one"), (5, "ONE"), (6, "one two"), (None, "one"), (None, "alone in the world"), (7, "word " * 20000), (7, "word " * 20000), (8, "É x y"), (9, "é x y")]
    docs = spark.createDataFrame([(d, t, "f", 0) for d, t in rows], "doc_id long, text string, fp string, id long")
    assert sorted(map(tuple, near_duplicates(docs).collect()), key=str) == brute(rows)
    assert near_duplicates(docs.limit(0)).collect() == []


def similar_by_pairs(rows, words=5, similarity=0.8):
    sets = []
    for _, t in rows:
        w = (t or "").encode().lower().split()
        sets.append({b" ".join(w[i : i + words]) for i in range(max(1, len(w) - words + 1))} if w else set())
    label = [d for d, _ in rows]
    links = [(i, j) for i in range(len(rows)) for j in range(i) if len(sets[i] & sets[j]) >= similarity * len(sets[i] | sets[j])]
    changed = True
    while changed:
        changed = False
        for i, j in links:
            if label[i] != label[j]:
                label[i] = label[j] = min(label[i], label[j])
                changed = True
    return {d: c for (d, _), c in zip(rows, label)}, links


def test_similar_documents_of_the_table(spark):
    """The classes are those of all similar pairs."""
    rows = [tuple(r.values()) for r in pq.read_table("/root/testdata/sf0.01/documents.parquet", columns=["doc_id", "text"]).to_pylist()]
    want, links = similar_by_pairs(rows)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.id: r.class_id for r in similar_classes(docs).collect()}
    assert len(links) > 20 and {i: got.get(i, i) for i in want} == want
    left = drop_similar(docs)
    assert {r.doc_id for r in left.collect()} == {d for d, _ in rows} - {i for i, c in got.items() if i != c}


def test_similar_edited_copies(spark):
    r = random.Random(9)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(r.randint(2, 8)))
    rows = []
    for g in range(40):
        base = [word() for _ in range(r.randint(100, 600))]
        rows.append((len(rows), " ".join(base)))
        for _ in range(r.randint(0, 6)):
            copy = list(base)
            for _ in range(max(1, len(base) // 100)):
                copy[r.randrange(len(copy))] = word()
            rows.append((len(rows), " ".join(copy)))
    want, _ = similar_by_pairs(rows)
    got = {r.id: r.class_id for r in similar_classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert {i: got.get(i, i) for i in want} == want


def test_similar_defined_cases(spark):
    rows = [(1, None), (2, ""), (3, " \t"), (4, "one two"), (5, "ONE  two"), (6, "one two three"), (None, "one two"), (7, "word " * 9000 + "end"), (8, "word " * 9000 + "end"), (8, "other"), (9, "lone")]
    docs = spark.createDataFrame([(d, t, "f", 0) for d, t in rows], "doc_id long, text string, fp string, id long")
    got = {r.id: r.class_id for r in similar_classes(docs).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4, 7: 7, 8: 7}
    assert drop_similar(docs).columns == docs.columns
    assert similar_classes(docs.limit(0)).collect() == []


def test_similar_cut_and_extended_copies(spark):
    """Copies whose word sets changed by up to a fifth, which the SimHash tables alone miss."""
    r = random.Random(4)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(r.randint(2, 8)))
    notice = [word() for _ in range(40)]
    texts = []
    for _ in range(60):
        base = [word() for _ in range(r.randint(50, 500))] + notice
        n = len(base)
        texts += [base, base[: n - n // 10], base[: n - n * 18 // 100], base + [word() for _ in range(n // 10)], base[n // 7 :]]
    rows = list(enumerate(" ".join(t) for t in texts))
    r.shuffle(rows)
    want, links = similar_by_pairs(rows)
    assert len(links) > 200
    got = {x.id: x.class_id for x in similar_classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    roots = {}
    for i, c in want.items():
        roots[c] = min(roots.get(c, i), i)
    assert {i: got.get(i, i) for i in want} == {i: roots[c] for i, c in want.items()}


def test_similar_members_of_a_bucket_whose_smallest_is_not(spark):
    """All of one fingerprint; 2 and 3 are similar to each other, not to 1."""
    rows = [(1, "ha"), (2, "ha " * 10), (3, "ha " * 12)]
    got = {r.id: r.class_id for r in similar_classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {2: 2, 3: 2}


def test_rows_that_share_an_id_are_told_apart(spark):
    words = [f"w{i}" for i in range(200)]
    text, other = " ".join(words), " ".join(f"v{i}" for i in range(200))
    near = " ".join([*words[:-1], "end"])
    rows = [(1, text), (2, near), (2, other), (None, near), (None, "alone in this table"), (3, " ".join(reversed(words))), (5, text)]
    docs = spark.createDataFrame([(i, t, n) for n, (i, t) in enumerate(rows)], "doc_id long, text string, fp0 int")
    left = drop_similar(docs)
    assert left.columns == docs.columns
    assert sorted(left.select("fp0").toPandas()["fp0"]) == [0, 2, 4, 5]
    bits = sorted(drop_near_duplicates(docs).select("fp0").toPandas()["fp0"])
    assert {0, 2, 4, 5} >= set(bits) - {1} and 0 in bits


def test_shared_keys_over_batch_borders():
    """Rows sorted by key and id, cut anywhere: what several ids have goes out once."""
    for seed in range(200):
        r = random.Random(seed)
        rows = sorted((r.randrange(12), r.randrange(6), 7) for _ in range(r.randrange(60)))
        batches, at = [], 0
        while at < len(rows):
            n = r.randrange(1, 6)
            part = rows[at : at + n]
            batches.append(pa.RecordBatch.from_arrays([pa.array([x[i] for x in part], pa.int64()) for i in range(3)], names=["key", "id", "n"]))
            at += n
        got = [tuple(x.values()) for b in _shared_keys(iter(batches)) for x in b.to_pylist()]
        of_key = Counter(k for k, _, _ in set(rows))
        assert sorted(got) == sorted(x for x in set(rows) if of_key[x[0]] > 1)


def test_few_links_are_joined_on_the_driver_alike(spark):
    r = random.Random(41)
    pairs = [(r.randrange(300), r.randrange(300)) for _ in range(180)] + [(i, i + 1) for i in range(1000, 1200)]
    links = spark.createDataFrame(pairs, "a long, b long")
    whole, few = ({(x.node, x.root) for x in components(links, Scratch(spark, "t"), few=n).collect()} for n in (0, 1000))
    assert few == whole and (1200, 1000) in few


def test_wide_parities_bound_the_difference():
    rng = np.random.default_rng(5)
    for n in (3, 511, 512, 700, 1030, 3000, 40_000):
        own = np.unique(rng.integers(0, 1 << 63, n, dtype=np.int64).astype(np.uint64) * np.uint64(2))
        other = np.concatenate([own[: len(own) * 9 // 10], rng.integers(0, 1 << 63, n // 8, dtype=np.int64).astype(np.uint64)])
        x, y = _wide_parities(own), _wide_parities(np.unique(other))
        assert bool(x) == (n > 511)
        size = min(len(x), len(y))
        if size:
            assert _folded(x, 128).tobytes() == _parities(own)
            assert int(np.bitwise_count(_folded(x, size) ^ _folded(y, size)).sum()) <= len(np.setxor1d(own, other))


def test_long_texts_that_share_a_half_are_told_apart_without_their_sets(spark, monkeypatch):
    """The sets of such pairs were written and shuffled, and stayed in the shared folder to the end."""
    r = random.Random(42)
    word = lambda: str(r.randrange(10**9))
    half = [word() for _ in range(2000)]
    rows = [(i, " ".join([*half, *(word() for _ in range(1500))])) for i in range(6)]
    rows += [(6, rows[0][1] + " " + word())]
    kept = []
    keep, drop = Scratch.keep, Scratch.drop
    monkeypatch.setattr(Scratch, "keep", lambda self, df: kept.append(keep(self, df)) or kept[-1])
    sets = []
    monkeypatch.setattr(Scratch, "drop", lambda self, df: (sets.append(df.count()) if "shingles" in df.columns else None, drop(self, df)))
    got = {x.id: x.class_id for x in similar_classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {0: 0, 6: 0}
    assert len(sets) == sum("shingles" in t.columns for t in kept) and max(sets) == 2


def test_group_of_near_copies_is_not_paired(spark, monkeypatch, tmp_path):
    """Every two members of a group met in a join, with the square of its size; buckets of several blocks lose no link."""
    r = random.Random(43)
    base = [f"w{r.randrange(10**6)}" for _ in range(150)]
    texts = [[w for i, w in enumerate(base) if i not in gone] for gone in (set(r.sample(range(150), 4)) for _ in range(400))]
    rows = [(i, " ".join(t)) for i, t in enumerate(texts)]
    want, links = similar_by_pairs(rows)
    assert 50 < len(links) < 800 and len(set(want.values())) > 1
    roots = {}
    for i, c in want.items():
        roots[c] = min(roots.get(c, i), i)
    not_far, kept, keep = simhash._not_far, [], Scratch.keep

    def counted(similarity):
        run = not_far(similarity)

        def count(batches):
            for batch in batches:
                with open(tmp_path / "joined", "a") as log:
                    log.write(f"{batch.num_rows}\n")
                yield from run([batch])

        return count

    monkeypatch.setattr(simhash, "_not_far", counted)
    monkeypatch.setattr(Scratch, "keep", lambda self, df: kept.append((df.columns, (out := keep(self, df)).count())) or out)
    for block in (2048, 64):
        kept.clear()
        got = {x.id: x.class_id for x in similar_classes(spark.createDataFrame(rows, "doc_id long, text string"), block=block).collect()}
        assert {i: got.get(i, i) for i in want} == {i: roots[c] for i, c in want.items()}
        candidates, *pairs = [n for columns, n in kept if columns == ["u", "v"]]
        assert max(pairs) < max(candidates, 10 * len(rows))
    # the candidates of fingerprints, a forest of each of their buckets, are all that bitmaps are joined to
    assert sum(map(int, (tmp_path / "joined").read_text().split())) <= 2 * (candidates + len(rows)) < len(rows) ** 2 / 4


def test_met_equals_all_pairs():
    """Rows sorted by bucket, cut anywhere: the nearest of each and all pairs are those of brute force."""
    for seed in range(60):
        rng = np.random.default_rng(seed)
        n = int(rng.integers(0, 60))
        key, part = np.sort(rng.integers(0, 5, n)), np.zeros(n, np.int64)
        side, root, size = np.where(key == 1, rng.integers(0, 2, n), -1), rng.integers(0, 6, n), rng.integers(90, 140, n)
        odd = [np.packbits(rng.random(1024) < 0.012).tobytes() for _ in range(n)]
        table = pa.table({"key": key, "part": part, "side": side, "id": np.arange(n), "root": root, "n": size, "odd": pa.array(odd, pa.binary())})
        want = {}
        for i in range(n):
            for j in range(i):
                gap = (int.from_bytes(odd[i]) ^ int.from_bytes(odd[j])).bit_count()
                if key[i] == key[j] and root[i] != root[j] and (side[i] < 0 or side[i] != side[j]) and min(size[i], size[j]) >= 0.8 * max(size[i], size[j]) and 9 * gap <= size[i] + size[j]:
                    want[i, j] = gap / (size[i] + size[j])
        batches = table.to_batches(max_chunksize=int(rng.integers(1, 9)))
        assert sorted((u, v) for b in simhash._met(0.8, True)(iter(batches)) for u, v in zip(*b.to_pydict().values(), strict=True)) == sorted(want)
        got = [x for b in simhash._met(0.8, False)(iter(batches)) for x in b.to_pylist()]
        of = {i: [want[p] for p in want if i in p] for i in range(n)}
        assert sorted(x["id"] for x in got) == [i for i in range(n) if of[i]]
        for x in got:
            assert want[max(x["id"], x["v"]), min(x["id"], x["v"])] == min(of[x["id"]])
            assert x["open"] == any(len(of[i]) > 1 for i in range(n) if key[i] == x["key"])


def test_many_rows_that_look_few_are_not_broadcast(spark, monkeypatch):
    """Spark took the keys of all tables, and the links of a bucket, for as small as the fingerprints they come from."""
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    r = random.Random(44)
    prints = Scratch(spark, "test").keep(spark.createDataFrame([(r.randrange(1 << 62),) for _ in range(2000)], "fp long"))
    assert "Broadcast" not in plan(links_within(prints, 4)) and "SortMergeJoin" in plan(links_within(prints, 4))
    rows = [(r["doc_id"], r["text"]) for r in pq.read_table(f"{SF}/documents.parquet", columns=["doc_id", "text"]).to_pylist()]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = sorted(map(tuple, similar_classes(docs).collect()))
    keep, plans = Scratch.keep, []
    monkeypatch.setattr(Scratch, "keep", lambda self, df: plans.append((df.columns, plan(df))) or keep(self, df))
    stars = similar_classes(docs, max_broadcast=1)
    candidates = next(p for columns, p in plans if columns == ["u", "v"])
    assert "Broadcast" not in candidates and candidates.count("SortMergeJoin") == 8  # keys, links with either end, copies; two seeds
    assert "Broadcast" not in plan(docs.join(stars.select("id"), docs["doc_id"] == stars["id"], "left_anti"))
    assert want and sorted(map(tuple, stars.collect())) == want
    links = spark.createDataFrame([(r.randrange(300), r.randrange(300)) for _ in range(180)], "a long, b long")
    whole = sorted(map(tuple, components(links, Scratch(spark, "test")).collect()))
    plans.clear()
    assert sorted(map(tuple, components(links, Scratch(spark, "test"), max_broadcast=1).collect())) == whole
    assert not any("Broadcast" in p for _, p in plans)
