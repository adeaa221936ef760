"""SimHash near-duplicates by covering locality-sensitive hashing.

Every bit position gets a non-zero code of radius + 1 bits; table v, one for each
non-zero v, keeps the positions whose code has odd inner product with v.  Two
fingerprints within the radius differ at no more than ``radius`` positions, whose
codes leave some v orthogonal to all of them: in that table both have one key.
So no pair within the radius is missed, and each key still holds about half of
the 64 bits.

Only distinct fingerprints enter the tables, and a bucket gives a spanning forest
of its links instead of its pairs.  A bucket of more than ``block`` fingerprints
is cut into blocks by a hash, and each pair of blocks is compared on its own, so
no task holds more than two blocks and no link is lost.  Components are found by
alternating large-star and small-star rounds over tables in the shared folder.
Spark takes a packed file, or what an explode makes of it, for far smaller than its
rows in memory: what holds a row for each table is joined by shuffle, and so is a
table of more counted rows than one broadcast may have.

``similar_classes`` finds documents that share most of their word shingles, which
lie further apart in bits than a covering can reach.  Its fingerprints are those
of the sets of distinct words, which an edit hardly changes, under several seeds;
covering tables give candidates, and the Jaccard similarity of the shingle sets
decides.  First each document is compared with its smallest candidate; then the
candidates that are not yet in one class are.

That joins most copies early but misses pairs, so a prefix filter completes it.
In any one order of all shingles, the first one that two sets of similarity t
share is among the first n - ceil(t n) + 1 of either.  Documents are bucketed by
those; each pair of a bucket is then in one class, too different in size, or
compared.  The order puts what is frequent in a sample of the documents last,
which keeps buckets small; it changes the work, not the result.  A bitmap of
parities bounds the difference of two sets from below.  It goes into the buckets
with the document, so those are walked by a task each (large ones in pairs of
blocks) and no pair becomes a row before its sizes and bitmaps allow the
similarity.  A document hands on the nearest such member of another class, one
row whatever the size of its bucket, while that finds links; what is open then is
handed on in pairs.  For long texts a bitmap of more cells than the set has
shingles spares most pairs the comparison of the sets themselves.

Defined cases: a null or empty text has fingerprint zero, which links like any
other; null ids lose against any other id in a component; repeated rows agree;
an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, has_repeats, lean, text_of, with_row_keys

BITS = 64


def shingle_hashes(text: str, words: int = 3, seed: int = 42) -> np.ndarray:
    """XXH64 of the word shingles, repeats included; A-Z lower-cased, words parted by ASCII white space."""
    import xxhash

    token = text.encode("utf-8", "surrogatepass").lower().split()
    if not token:
        return np.zeros(0, np.uint64)
    shingles = [b" ".join(token[i : i + words]) for i in range(max(1, len(token) - words + 1))] if words > 1 else token
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(s, seed) for s in shingles), np.uint64, len(shingles))


def majority(hashes: np.ndarray) -> int:
    """The bits that are set in over half of the hashes."""
    if not len(hashes):
        return 0
    ones = np.zeros(BITS, np.int64)
    for part in range(0, len(hashes), 1 << 14):
        bits = np.unpackbits(hashes[part : part + (1 << 14)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones += bits.sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def fingerprint(text: str, words: int = 3, seed: int = 42) -> int:
    return majority(shingle_hashes(text, words, seed))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 3, seed: int = 42) -> DataFrame:
    """``id, fp`` with the 64 bits of the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values = [fingerprint(t.as_py(), words, seed) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.array(values, np.uint64).view(np.int64))], names=["id", "fp"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), text_of(text_col).alias("text"))
    return rows.mapInArrow(lean(run), "id long, fp long")


#: Rows of a few numbers that one broadcast may have.
BROADCAST_ROWS = 500_000


def _fitted(df: DataFrame, rows: int, most: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` for a join: by shuffle if it has more rows than one broadcast may have, whatever size Spark takes it for."""
    return df if rows <= most else df.hint("merge")


def covering_masks(radius: int) -> list[int]:
    """The positions of each table as a signed 64-bit mask."""
    codes = [i % ((1 << (radius + 1)) - 1) + 1 for i in range(BITS)]
    masks = [sum(1 << i for i, c in enumerate(codes) if (c & v).bit_count() & 1) for v in range(1, 1 << (radius + 1))]
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def _forest(values: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """A spanning forest of the links within one bucket of distinct fingerprints."""
    n, parent = len(values), list(range(len(values)))

    def root(i):
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    found = []
    bits = values.view(np.uint64)
    for i in range(n - 1):
        for j in np.flatnonzero(np.bitwise_count(bits[i + 1 :] ^ bits[i]) <= radius) + i + 1:
            a, b = root(i), root(int(j))
            if a != b:
                parent[max(a, b)] = min(a, b)
                found.append((int(values[i]), int(values[j])))
    return found


def _bucket_links(radius: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None  # rows of the last bucket seen, which the next batch may go on with

        def links(rows: np.ndarray) -> pa.RecordBatch:
            edges: list[tuple[int, int]] = []
            if len(rows):
                starts = np.flatnonzero(np.any(rows[1:, :3] != rows[:-1, :3], axis=1)) + 1
                bounds = np.concatenate([[0], starts, [len(rows)]])
                for k in np.flatnonzero(np.diff(bounds) > 1):
                    edges += _forest(np.ascontiguousarray(rows[bounds[k] : bounds[k + 1], 3]), radius)
            a, b = zip(*edges, strict=True) if edges else ((), ())
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

        for batch in batches:
            rows = np.stack([c.to_numpy() for c in batch.columns], axis=1)
            rows = rows if held is None else np.concatenate([held, rows])
            if not len(rows):
                continue
            last = int(np.flatnonzero(np.any(rows[:, :3] != rows[-1, :3], axis=1))[-1]) + 1 if np.any(rows[:, :3] != rows[-1, :3]) else 0
            yield links(rows[:last])
            held = rows[last:]
        if held is not None:
            yield links(held)

    return run


def links_within(distinct: DataFrame, radius: int = 3, block: int = 2048) -> DataFrame:
    """Links ``a, b`` that join just what the pairs within the radius join, from rows of distinct ``fp``.

    The links of a bucket form a spanning forest of it.
    """
    masks = covering_masks(radius)
    tables = F.array(*[F.struct(F.lit(t).cast("long").alias("t"), F.col("fp").bitwiseAND(F.lit(m)).alias("key")) for t, m in enumerate(masks)])
    keyed = distinct.select("fp", F.inline(tables))
    # only buckets of two and more have anything to compare, only those above a block need cutting
    sized = keyed.groupBy("t", "key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    # Spark takes either for about as small as ``distinct``
    keyed = keyed.join(sized.hint("merge"), ["t", "key"])
    blocks = F.ceil(F.col("n") / block).cast("long")
    own = F.pmod(F.xxhash64("fp"), blocks)
    pairs = F.transform(F.sequence(F.lit(0).cast("long"), blocks - 1), lambda other: F.least(own, other) * blocks + F.greatest(own, other))
    dealt = keyed.select("t", "key", "fp", F.explode(pairs).alias("pair")).select("t", "key", "pair", "fp")
    return dealt.repartition("t", "key", "pair").sortWithinPartitions("t", "key", "pair", "fp").mapInArrow(lean(_bucket_links(radius)), "a long, b long")


#: Links that ``similar_classes`` joins on the driver, 16 bytes each; a round of stars over as few is a dozen stages.
FEW_LINKS = 100_000


def _rooted(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Every node of the links and the smallest node it reaches."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y, root = at[: len(a)], at[len(a) :], np.arange(len(nodes))
    while True:
        least = np.minimum(root[x], root[y])
        new = root.copy()
        for side in (x, y):
            np.minimum.at(new, root[side], least)  # the root learns of it, and all that hang on it
            np.minimum.at(new, side, least)
        new = new[new]
        if np.array_equal(new, root):
            return nodes, nodes[root]
        root = new


def components(links: DataFrame, scratch: Scratch, max_rounds: int = 60, few: int = 0, max_broadcast: int = BROADCAST_ROWS) -> DataFrame:
    """``node, root`` for every node with a link, root being the smallest node it reaches.

    Large-star hangs a node's larger neighbours on its smallest one, small-star
    its smaller ones; the links are a set of stars, each round's own input, when
    neither changes anything.  A node of any degree is combined on the map side
    and joined by the adaptive join.  At most ``few`` links are joined on the driver,
    and stars of more than ``max_broadcast`` are joined by shuffle.
    """
    state = lambda df: tuple(df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
    pairs = links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    edges = scratch.keep(pairs)
    before = state(edges)
    if before[0] <= few:
        got = edges.toArrow()
        scratch.drop(edges)
        node, root = _rooted(*(got.column(c).to_numpy() for c in ("u", "v")))
        stars = scratch.keep(links.sparkSession.createDataFrame(pa.table({"node": pa.array(node, pa.int64()), "root": pa.array(root, pa.int64())}), "node long, root long"))
        return _fitted(stars, before[0], max_broadcast)
    for _ in range(max_rounds):
        if before[0] == 0:
            break
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(_fitted(least, before[0], max_broadcast), "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = scratch.keep(large)
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(_fitted(least, before[0], max_broadcast), "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        new = scratch.keep(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct())
        scratch.drop(edges)
        scratch.drop(large)
        edges, after = new, state(new)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    stars = edges.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
    return _fitted(stars, before[0], max_broadcast)


def near_duplicates(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 3, radius: int = 3, seed: int = 42, block: int = 2048
) -> DataFrame:
    """One row per document: id, ``fingerprint`` (16 hex digits), ``component_id`` (the smallest id it reaches)."""
    scratch = Scratch(docs.sparkSession, "simhash")
    prints = scratch.keep(fingerprints(docs, id_col, text_col, words, seed))
    distinct = scratch.keep(prints.groupBy("fp").agg(F.min("id").alias("least")))
    stars = components(scratch.keep(links_within(distinct.select("fp"), radius, block)), scratch)
    rooted = distinct.join(stars, distinct["fp"] == stars["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    of_root = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    of_print = rooted.join(of_root, "root").select("fp", "component_id")
    hexed = F.lower(F.lpad(F.hex("fp"), 16, "0"))
    return prints.join(of_print, "fp").select(F.col("id").alias(id_col), hexed.alias("fingerprint"), "component_id")


def _reseeded(hashes: np.ndarray, seed: int) -> np.ndarray:
    """Other hashes of the same items: a mix of theirs with the seed."""
    x = hashes + np.uint64(seed * 0x9E3779B97F4A7C15 % (1 << 64))
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


#: Bits of a shingle that choose its cell of the narrow bitmap, and at most of the wide one.
NARROW, WIDEST = 10, 15


def _parities(shingles: np.ndarray, bits: int = NARROW) -> bytes:
    """For each cell, whether an odd number of the shingles falls into it."""
    cells = np.bincount((shingles >> np.uint64(64 - bits)).astype(np.int64), minlength=1 << bits)
    return np.packbits((cells & 1).astype(np.uint8)).tobytes()


def _wide_parities(shingles: np.ndarray) -> bytes:
    """The same of at least two cells a shingle; nothing where the narrow bitmap has as many."""
    bits = min(WIDEST, len(shingles).bit_length() + 1)
    return _parities(shingles, bits) if bits > NARROW else b""


def _folded(cells: bytes, size: int) -> np.ndarray:
    """A bitmap of fewer cells, each the parity of neighbouring ones."""
    bits = np.unpackbits(np.frombuffer(cells, np.uint8))
    return np.packbits(bits.reshape(8 * size, -1).sum(axis=1) & 1)


def _sketches(seeds: int, words: int):
    """Fingerprints of the set of words, and size, parities and wide parities of the set of shingles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, sizes, odd, wide = [], [], [], []
            for text in batch.column(1):
                single = np.unique(shingle_hashes(text.as_py(), 1))
                rows.append([majority(_reseeded(single, i)) for i in range(seeds)])
                own = np.unique(shingle_hashes(text.as_py(), words))
                sizes.append(len(own))
                odd.append(_parities(own))
                wide.append(_wide_parities(own))
            prints = np.array(rows, np.uint64).reshape(-1, seeds).view(np.int64)
            columns = [pa.array(np.ascontiguousarray(prints[:, i])) for i in range(seeds)] + [pa.array(sizes, pa.int64()), pa.array(odd, pa.binary()), pa.array(wide, pa.binary())]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=["id", *(f"fp{i}" for i in range(seeds)), "n", "odd", "wide"])

    return run


def _shingle_sets(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [np.unique(shingle_hashes(t.as_py(), words)).tobytes() for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.binary())], names=["id", "shingles"])

    return run


def _shared_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows sorted by key and id, once each: those whose key has another id.  Holds one row between batches."""
    held: np.ndarray | None = None  # last row seen
    shared = False  # whether it is out already, or has to go out with its key's next row

    def out(rows: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(rows[:, i])) for i in range(3)], names=["key", "id", "n"])

    for batch in batches:
        rows = np.stack([c.to_numpy() for c in batch.columns], axis=1)
        if held is not None:
            rows = np.concatenate([held[None, :], rows])
        if not len(rows):
            continue
        fresh = np.ones(len(rows), bool)
        fresh[1:] = np.any(rows[1:, :2] != rows[:-1, :2], axis=1)
        rows = rows[fresh]
        same = rows[1:, 0] == rows[:-1, 0]
        chosen = np.concatenate([same, [False]]) | np.concatenate([[False], same])
        last_shared = bool(chosen[-1]) or (len(rows) == 1 and shared)
        if shared:
            chosen[0] = False  # it went out with the batch before
        yield out(rows[chosen])
        held, shared = rows[-1], last_shared


def _prefixes(words: int, similarity: float, frequent: np.ndarray, counts: np.ndarray):
    """``key, id, n``: the first shingles of each set, rare ones first, and the set's size; an empty set has key 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, sizes = [], []
            for text in batch.column(1):
                own = np.unique(shingle_hashes(text.as_py(), words))
                if len(frequent) and len(own):
                    at = np.minimum(np.searchsorted(frequent, own), len(frequent) - 1)
                    own_counts = np.where(frequent[at] == own, counts[at], 0)
                    ordered = own[np.argsort(own_counts, kind="stable")]
                else:
                    ordered = own
                keys.append(ordered[: len(own) - math.ceil(similarity * len(own) - 1e-9) + 1] if len(own) else np.zeros(1, np.uint64))
                sizes.append(len(own))
            long = [len(k) for k in keys]
            ids = np.repeat(batch.column(0).to_numpy(zero_copy_only=False), long)
            rows = [pa.array(np.concatenate([*keys, np.zeros(0, np.uint64)]).view(np.int64)), pa.array(ids, pa.int64()), pa.array(np.repeat(np.array(sizes, np.int64), long), pa.int64())]
            yield pa.RecordBatch.from_arrays(rows, names=["key", "id", "n"])

    return run


def _frequent(texts: DataFrame, words: int, among: int = 10_000, most: int = 1 << 17) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that several documents of a sample have, and in how many: at most ``most``, sorted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [np.unique(shingle_hashes(t.as_py(), words)) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([*sets, np.zeros(0, np.uint64)]).view(np.int64))], names=["key"])

    step = max(1, texts.count() // among)
    sample = texts.where(F.pmod(F.xxhash64("id"), F.lit(step)) == 0)
    counted = sample.mapInArrow(lean(run), "key long").groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 2")
    rows = counted.orderBy(F.desc("n"), "key").limit(most).toArrow()
    keys, n = rows.column(0).to_numpy().view(np.uint64), rows.column(1).to_numpy()
    order = np.argsort(keys)
    return keys[order], n[order]


def _not_far(similarity: float):
    """The pairs whose parities allow the similarity: sets that differ in d shingles differ in d cells at most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint64).reshape(batch.num_rows, -1) for i in (3, 5))
            apart = np.bitwise_count(x ^ y).sum(axis=1)
            both = batch.column(2).to_numpy() + batch.column(4).to_numpy()
            kept = batch.filter(pa.array(apart <= both * (1 - similarity) / (1 + similarity) + 1e-6))
            yield pa.RecordBatch.from_arrays([kept.column(0), kept.column(1)], names=["u", "v"])

    return run


def _met(similarity: float, every: bool):
    """Of rows sorted by bucket, the pairs of different roots whose sizes and parities allow the similarity.

    With ``every`` these as ``u, v``; else each row that is in one, with the member
    ``v`` nearest to it and whether the bucket has pairs that are left out by that.
    Holds one bucket and a batch; rows of one ``side`` meet elsewhere.
    """

    def walk(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        if not rows.num_rows:
            return
        key, part, side, ids, root, n = (rows.column(i).to_numpy() for i in range(6))
        odd = np.frombuffer(b"".join(rows.column(6).to_pylist()), np.uint64).reshape(len(key), -1)
        bounds = np.concatenate([[0], np.flatnonzero((key[1:] != key[:-1]) | (part[1:] != part[:-1])) + 1, [len(key)]])
        left = np.repeat(bounds[1:], np.diff(bounds)) - np.arange(len(key))
        mate, gap, passed = np.full(len(key), -1), np.full(len(key), np.inf), np.zeros(len(key), np.int64)
        x = np.arange(len(key))
        for ahead in range(1, int(left.max())):  # all rows meet the one so far ahead of them at once
            x = x[left[x] > ahead]
            a, b = x, x + ahead
            meet = (root[a] != root[b]) & ((side[a] < 0) | (side[a] != side[b])) & (np.minimum(n[a], n[b]) >= np.maximum(n[a], n[b]) * similarity - 1e-6)
            a, b = a[meet], b[meet]
            apart, both = np.bitwise_count(odd[a] ^ odd[b]).sum(axis=1), n[a] + n[b]
            near = apart <= both * (1 - similarity) / (1 + similarity) + 1e-6
            a, b = a[near], b[near]
            if every:
                if len(a):
                    yield pa.RecordBatch.from_arrays([pa.array(np.maximum(ids[a], ids[b])), pa.array(np.minimum(ids[a], ids[b]))], names=["u", "v"])
                continue
            share = apart[near] / np.maximum(both[near], 1)
            for one, other in ((a, b), (b, a)):
                passed[one] += 1
                closer = share < gap[one]
                gap[one[closer]], mate[one[closer]] = share[closer], other[closer]
        if every:
            return
        open_ = np.repeat(np.maximum.reduceat(passed, bounds[:-1]) > 1, np.diff(bounds))
        out = np.flatnonzero(passed)
        took = rows.take(pa.array(out)).drop_columns(["root"])
        took = took.append_column("v", pa.array(ids[mate[out]])).append_column("open", pa.array(open_[out]))
        yield from took.combine_chunks().to_batches()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None  # rows of the last bucket seen, which the next batch may go on with
        for batch in batches:
            if not batch.num_rows:
                continue
            rows = pa.Table.from_batches([batch])
            rows = rows if held is None else pa.concat_tables([held, rows])
            key, part = rows.column(0).to_numpy(), rows.column(1).to_numpy()
            other = np.flatnonzero((key != key[-1]) | (part != part[-1]))
            last = int(other[-1]) + 1 if len(other) else 0
            yield from walk(rows.slice(0, last))
            held = rows.slice(last)
        if held is not None:
            yield from walk(held)

    return run


def _nearer(similarity: float):
    """Of pairs that are not far, those whose wide parities allow the similarity too; a pair without them stays."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            stay = []
            for n, x, m, y in zip(*(batch.column(i).to_pylist() for i in (2, 3, 4, 5)), strict=True):
                size = min(len(x), len(y))
                apart = int(np.bitwise_count(_folded(x, size) ^ _folded(y, size)).sum()) if size else 0
                stay.append(apart <= (n + m) * (1 - similarity) / (1 + similarity) + 1e-6)
            kept = batch.filter(pa.array(stay, pa.bool_()))
            yield pa.RecordBatch.from_arrays([kept.column(0), kept.column(1)], names=["u", "v"])

    return run


def _similar(similarity: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            stay = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                a, b = np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64)
                small, large = min(len(a), len(b)), max(len(a), len(b))
                if not large or small < similarity * large:
                    stay.append(not large)
                    continue
                both = len(np.intersect1d(a, b, assume_unique=True))
                stay.append(both >= similarity * (len(a) + len(b) - both))
            kept = batch.filter(pa.array(stay, pa.bool_()))
            yield pa.RecordBatch.from_arrays([kept.column(0), kept.column(1)], names=["a", "b"])

    return run


def similar_classes(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, similarity: float = 0.8,
    radius: int = 4, seeds: int = 2, block: int = 2048, max_broadcast: int = BROADCAST_ROWS,
) -> DataFrame:
    """``id, class_id`` of the documents that are similar to another one: the smallest id of the class.

    Complete: no pair of the similarity is missed, whatever ``radius`` and ``seeds``.
    Rows with null ids are in no class; rows that repeat an id are one document of
    several texts.  Texts without words are similar to one another.  The ids of at
    most ``max_broadcast`` pairs are broadcast to pick texts; more are joined by
    shuffle, and so are tables of more fingerprints, links or pairs.
    """
    scratch = Scratch(docs.sparkSession, "similar")
    texts = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), text_of(text_col).alias("text"))
    names = [f"fp{i}" for i in range(seeds)]
    prints = scratch.keep(texts.mapInArrow(lean(_sketches(seeds, words)), ", ".join(["id long", *(f"{n} long" for n in names), "n long", "odd binary", "wide binary"])))
    documents = prints.count()
    candidates, leasts = None, []
    for name in names:
        least = scratch.keep(prints.groupBy(F.col(name).alias("fp")).agg(F.min("id").alias("least")))
        leasts.append(least)
        links = links_within(least.select("fp"), radius, block)
        one, other = least.select(F.col("fp").alias("a"), F.col("least").alias("u")), least.select(F.col("fp").alias("b"), F.col("least").alias("v"))
        # a fingerprint has links in each table, Spark takes them for fewer than fingerprints
        linked = links.hint("merge").join(one, "a").join(other.hint("merge"), "b").select("u", "v")
        same = prints.select("id", F.col(name).alias("fp")).join(_fitted(least, documents, max_broadcast), "fp").where("id <> least").select(F.col("id").alias("u"), F.col("least").alias("v"))
        found = linked.unionByName(same)
        candidates = found if candidates is None else candidates.unionByName(found)
    candidates = scratch.keep(candidates.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    for least in leasts:
        scratch.drop(least)
    posted = texts.mapInArrow(lean(_prefixes(words, similarity, *_frequent(texts, words))), "key long, id long, n long")
    # one shuffle; what passes is what several documents post
    live = scratch.keep(posted.repartition("key").sortWithinPartitions("key", "id").mapInArrow(lean(_shared_keys), "key long, id long, n long"))
    scratch.release()
    sketch = lambda name, n, odd: prints.select(F.col("id").alias(name), F.col("n").alias(n), F.col("odd").alias(odd))

    def only(rows: DataFrame, pairs: DataFrame, many: int) -> DataFrame:
        ids = pairs.select(F.col("u").alias("id")).unionByName(pairs.select(F.col("v").alias("id"))).distinct()
        return rows.join(F.broadcast(ids) if many <= max_broadcast else ids.hint("merge"), "id", "left_semi")

    def verified(pairs: DataFrame, narrow: bool = True) -> DataFrame:
        """The pairs of the similarity; what was written to find them is deleted.  ``narrow``: by the narrow parities first."""
        near = pairs
        if narrow:
            near = pairs.join(sketch("u", "nx", "ox"), "u").join(sketch("v", "ny", "oy"), "v").select("u", "v", "nx", "ox", "ny", "oy")
            near = near.mapInArrow(lean(_not_far(similarity)), "u long, v long")
        near = scratch.keep(near.distinct())
        many = near.count()
        wide = only(prints.select("id", "n", "wide"), near, many)
        wide = _fitted(near, many, max_broadcast).join(wide.toDF("u", "nx", "wx"), "u").join(wide.toDF("v", "ny", "wy"), "v").select("u", "v", "nx", "wx", "ny", "wy")
        nearer = scratch.keep(wide.mapInArrow(lean(_nearer(similarity)), "u long, v long"))
        scratch.drop(near)
        # only the texts that are left to compare are read again
        many = nearer.count()
        sets = scratch.keep(only(texts, nearer, many).mapInArrow(lean(_shingle_sets(words)), "id long, shingles binary"))
        scratch.release()
        full = _fitted(nearer, many, max_broadcast).join(sets.select(F.col("id").alias("u"), F.col("shingles").alias("x")), "u").join(sets.select(F.col("id").alias("v"), F.col("shingles").alias("y")), "v")
        out = scratch.keep(full.select(F.col("u").alias("a"), F.col("v").alias("b"), "x", "y").mapInArrow(lean(_similar(similarity)), "a long, b long"))
        for done in (nearer, sets):
            scratch.drop(done)
        return out

    first = verified(_fitted(candidates, candidates.count(), max_broadcast).groupBy("u").agg(F.min("v").alias("v")))
    stars = components(first, scratch, few=FEW_LINKS, max_broadcast=max_broadcast)
    of_u, of_v = stars.select(F.col("node").alias("u"), F.col("root").alias("ru")), stars.select(F.col("node").alias("v"), F.col("root").alias("rv"))
    open_ = candidates.join(of_u, "u", "left").join(of_v, "v", "left").where(F.coalesce("ru", "u") != F.coalesce("rv", "v")).select("u", "v")
    links = first.unionByName(verified(open_))
    scratch.drop(candidates)
    stars = components(links, scratch, few=FEW_LINKS, max_broadcast=max_broadcast)

    def with_root(rows: DataFrame) -> DataFrame:
        return rows.join(stars, rows["id"] == stars["node"], "left").withColumn("root", F.coalesce("root", "id")).drop("node")

    # what a bucket still has to compare: members of different classes
    rooted = with_root(live)
    mixed = rooted.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.min("n").alias("small"), F.max("n").alias("large"), F.count(F.lit(1)).alias("m")).where("lo < hi")
    if not has_repeats(prints, "id"):  # else n is of one of an id's texts
        mixed = mixed.where((F.col("m") > 2) | (F.col("small") >= F.col("large") * similarity - 1e-6))
    blocks = F.ceil(F.col("m") / block).cast("long")
    own = F.pmod(F.xxhash64("id"), blocks)
    parts = F.transform(
        F.sequence(F.lit(0).cast("long"), blocks - 1),
        lambda other: F.struct((F.least(own, other) * blocks + F.greatest(own, other)).alias("part"), F.when(own == other, F.lit(-1).cast("long")).otherwise(own).alias("side")),
    )
    rows = rooted.join(mixed.select("key", "m"), "key").select("key", "id", "root", F.inline(parts)).join(prints.select("id", "n", "odd"), "id")
    met = lambda rows, every, schema: rows.select("key", "part", "side", "id", "root", "n", "odd").repartition("key", "part").sortWithinPartitions("key", "part").mapInArrow(lean(_met(similarity, every)), schema)
    before = live
    while True:
        nearest = scratch.keep(met(rows, False, "key long, part long, side long, id long, n long, odd binary, v long, open boolean"))
        scratch.drop(before)
        scratch.release()
        more = verified(nearest.select(F.greatest("id", "v").alias("u"), F.least("id", "v").alias("v")), narrow=False)
        found = more.count()
        if found:
            links = links.unionByName(more)
            stars = components(links, scratch, few=FEW_LINKS, max_broadcast=max_broadcast)
        before = nearest
        if not nearest.where("open").limit(1).count():
            break
        rows = with_root(nearest.where("open").drop("v", "open"))
        if not found:
            links = links.unionByName(verified(met(rows, True, "u long, v long"), narrow=False))
            stars = components(links, scratch, few=FEW_LINKS, max_broadcast=max_broadcast)
            break
    scratch.drop(before)
    return stars.select(F.col("node").alias("id"), F.col("root").alias("class_id"))


def drop_similar(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The rows of ``docs`` with one row of each class of similar ones, that of the smallest id.

    Rows are told apart whatever their ids: one that repeats an id, or has none
    (these lose against all others), is compared and kept or dropped by itself.
    """
    rows, key = with_row_keys(docs, id_col, text_col, Scratch(docs.sparkSession, "similar-rows"))
    gone = similar_classes(rows, key, text_col, **options).where("id <> class_id").select(F.col("id").alias("__gone"))
    return rows.join(gone, rows[key] == gone["__gone"], "left_anti").select(*docs.columns)


def drop_near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The rows of ``docs`` with one row of each component, that of the smallest id; rows are told apart as by ``drop_similar``."""
    rows, key = with_row_keys(docs, id_col, text_col, Scratch(docs.sparkSession, "near-rows"))
    gone = near_duplicates(rows, key, text_col, **options).where(F.col(key) != F.col("component_id")).select(F.col(key).alias("__gone"))
    return rows.join(gone, rows[key] == gone["__gone"], "left_anti").select(*docs.columns)
