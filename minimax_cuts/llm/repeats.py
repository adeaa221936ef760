"""Repeated byte windows by a depth-limited radix sort of sampled suffixes.

A suffix matters only through its first ``depth`` bytes, and two suffixes equal
that far are a repeated window.  The passes go from a coarse digit to the whole
window and carry on only with groups that can still hold two equal suffixes:

1. Digit: the ``GRAM`` bytes at a window's anchor, the leftmost position of the
   smallest gram hash in it.  The anchor depends on the window's bytes alone, so
   equal windows have equal anchors at equal distance.  The neighbouring windows
   of one anchor are one row, a run: a row for some thirty bytes.  Groups of one
   gram with a single row are done: their windows occur once.
2. Digit: all bytes of the run.  Of equal runs all but the first go.  The first
   ones of each text go on where a gram has several.
3. Last digits: the windows' own bytes.  The runs of a gram that are left bring
   theirs, and their windows are sorted by most significant digits of eight bytes:
   a pass splits each group by its next digit and drops what is alone, so groups
   that reach the last digit are exactly the repeated windows.  A gram that many
   runs share is dealt out by whole window first.

Equal rows of a block of text are combined before any shuffle, the first one
going on.  A gram that is frequent in a block is dealt out by its runs in the
second pass too, with a mark in the gram's own group that says so; hence no group
is gathered in one task, and the passes are exact whatever is frequent where.
Equality of runs and of dealt-out windows is that of 128 bits of hashes whose
multipliers are drawn anew for each job, so no text can be made to collide; the
rest compares bytes.  What goes on to the third pass is joined by document.

Earlier means a smaller id, or an earlier start in the same document.  Defined
cases: a null text is empty; texts shorter than ``depth`` keep all; null ids come
last; rows that repeat an id are documents of their own, in the order of their
texts; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import hashlib
import random
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, lean, text_of

GRAM = 32
U = np.uint64
Odd = list[np.uint64]  # odd multipliers of the hashes, drawn for each job
BLOCK_BYTES = 2_000_000
#: So many runs of one gram in a block, or distinct ones in its group, make it one to be dealt out.
FREQUENT_IN_BLOCK, FREQUENT = 16, 2048
PLACE_BITS = 26

Block = list[tuple[int, int, bytes]]  # document, offset of the bytes in it, bytes


def multipliers(seed: int) -> Odd:
    draw = random.Random(seed)
    return [U(draw.getrandbits(64) | 1 | 1 << 63) for _ in range(5)]


def _mix(h: np.ndarray, odd: Odd) -> np.ndarray:
    h = h ^ (h >> U(31))
    h = h * odd[4]
    return h ^ (h >> U(29))


class Runs:
    """The runs of a block: anchors' grams, and the windows that share an anchor."""

    def __init__(self, block: Block, depth: int, odd: Odd):
        size = sum(len(b) for _, _, b in block)
        raw = np.zeros(size + depth + 64, np.uint8)
        raw[:size] = np.frombuffer(b"".join(b for _, _, b in block), np.uint8)
        lengths = np.array([len(b) for _, _, b in block], np.int64)
        ends = np.cumsum(lengths)
        words = np.ndarray((len(raw) - 7,), np.uint64, raw, 0, (1,))
        n = size + depth
        gram = np.zeros(n, np.uint64)
        for j in range(GRAM // 8):
            part = words[8 * j : 8 * j + n] * odd[j]
            part ^= part >> U(29)
            gram ^= part
            gram *= odd[4]
        gram ^= gram >> U(32)
        # smallest gram of each window, ties to the left, by doubling spans
        places = depth - GRAM + 1
        key = ((gram >> U(PLACE_BITS)) << U(PLACE_BITS)) | np.arange(n, dtype=np.uint64)
        span = 1
        while span * 2 <= places:
            key = np.minimum(key[:-span], key[span:])
            span *= 2
        key = np.minimum(key[:size], key[places - span : places - span + size])
        self.raw, self.gram, self.depth, self.odd = raw, gram, depth, odd
        inside = np.zeros(size + 1, np.int32)
        keeps = lengths >= depth
        np.add.at(inside, (ends - lengths)[keeps], 1)
        np.add.at(inside, (ends - depth + 1)[keeps], -1)
        starts = np.flatnonzero(np.cumsum(inside[:size]) > 0)
        anchor = (key[starts] & U((1 << PLACE_BITS) - 1)).astype(np.int64)
        del key
        if len(starts):
            cut = np.flatnonzero((np.diff(anchor) != 0) | (np.diff(starts) != 1)) + 1
            first, last = np.concatenate([[0], cut]), np.concatenate([cut, [len(starts)]]) - 1
        else:
            first = last = np.zeros(0, np.int64)
        self.begin, self.count, self.anchor = starts[first], last - first + 1, anchor[first]
        of = np.searchsorted(ends, self.begin, side="right")
        ids, offsets = np.array([d for d, _, _ in block], np.int64), np.array([o for _, o, _ in block], np.int64)
        self.shift = (offsets - (ends - lengths))[of] if len(of) else np.zeros(0, np.int64)
        self.doc = ids[of] if len(of) else np.zeros(0, np.int64)
        self.start = self.begin + self.shift  # in the document
        self.key = gram[self.anchor].view(np.int64)
        ahead = U(1) * (self.anchor - self.begin).astype(np.uint64)
        text = _mix(self.window(self.begin), odd) * odd[0] + _mix(self.window(self.begin + self.count - 1), odd) * odd[1]
        self.text = _mix(text + (self.count.astype(np.uint64) << U(8)) + ahead, odd).view(np.int64)

    def window(self, at: np.ndarray) -> np.ndarray:
        """Hash of the whole windows that start there, from the grams that cover them."""
        h = np.zeros(len(at), np.uint64)
        for j, o in enumerate([*range(0, self.depth - GRAM, GRAM), self.depth - GRAM]):
            h = _mix(h + self.gram[at + o] * self.odd[j % 4], self.odd)
        return h

    def take(self, chosen: np.ndarray) -> None:
        for name in ("begin", "count", "anchor", "shift", "doc", "start", "key", "text"):
            setattr(self, name, getattr(self, name)[chosen])


def _firsts(*columns: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order by all columns, and which rows in that order are the first of equal leading columns (all but the last two)."""
    order = np.lexsort(columns[::-1])
    new = np.ones(len(order), bool)
    if len(order) > 1:
        new[1:] = np.any([c[order][1:] != c[order][:-1] for c in columns[:-2]], axis=0)
    return order, new


def _combined(block: Block, depth: int, odd: Odd) -> tuple[Runs, np.ndarray]:
    """The runs that come first of their equals in the block; spans (doc, start, end) of the others."""
    runs = Runs(block, depth, odd)
    order, new = _firsts(runs.key, runs.text, runs.doc, runs.start)
    gone = order[~new]
    spans = np.stack([runs.doc[gone], runs.start[gone], runs.start[gone] + runs.count[gone] + depth - 1], axis=1)
    runs.take(order[new])
    return runs, _merged(spans)


def _merged(spans: np.ndarray) -> np.ndarray:
    """Unites the spans of a document that touch or overlap."""
    if not len(spans):
        return spans.reshape(0, 3)
    spans = spans[np.lexsort((spans[:, 1], spans[:, 0]))]
    doc_no = np.cumsum(np.concatenate([[0], spans[1:, 0] != spans[:-1, 0]])).astype(np.int64)
    shift = doc_no << 40
    reach = np.maximum.accumulate(spans[:, 2] + shift)
    new = np.concatenate([[True], spans[1:, 1] + shift[1:] > reach[:-1]])
    first = np.flatnonzero(new)
    last = np.concatenate([first[1:], [len(spans)]]) - 1
    return np.stack([spans[first, 0], spans[first, 1], reach[last] - shift[last]], axis=1)


def _blocks(batches: Iterator[pa.RecordBatch], depth: int) -> Iterator[Block]:
    """Texts in blocks of bounded size; a long one in pieces that share no window."""
    block, size = [], 0
    for batch in batches:
        for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            data = text.as_py().encode("utf-8", "surrogatepass")
            for at in range(0, max(1, len(data) - depth + 1), BLOCK_BYTES):
                piece = data[at : at + BLOCK_BYTES + depth - 1]
                block.append((doc, at, piece))
                size += len(piece)
                if size >= BLOCK_BYTES:
                    yield block
                    block, size = [], 0
    if block:
        yield block


def _batch(schema: pa.Schema, columns: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(columns, schema, strict=True)], schema=schema)


RUN_ROW = "key long, route int, text long, doc long, start long, count int, ahead int"
RUN_SCHEMA = pa.schema([("key", pa.int64()), ("route", pa.int32()), ("text", pa.int64()), ("doc", pa.int64()), ("start", pa.int64()), ("count", pa.int32()), ("ahead", pa.int32())])
SPAN_ROW = "kind int, doc long, start long, stop long"
SPAN_SCHEMA = pa.schema([("kind", pa.int32()), ("doc", pa.int64()), ("start", pa.int64()), ("stop", pa.int64())])
SPAN, FEW, MANY = 0, 1, 2  # kinds of the rows of SPAN_ROW: bytes that go; runs that go on to the third pass
PASSED, GROUP = -1, 0  # routes: a span on its way, the gram's own group; above, its dealt-out parts
PARTS = 64


def _scan_runs(depth: int, odd: Odd):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block in _blocks(batches, depth):
            runs, spans = _combined(block, depth, odd)  # sorted by gram
            n = len(runs.key)
            if n:
                first = np.flatnonzero(np.concatenate([[True], runs.key[1:] != runs.key[:-1]]))
                many = np.diff(np.concatenate([first, [n]])) >= FREQUENT_IN_BLOCK
                frequent = np.repeat(many, np.diff(np.concatenate([first, [n]])))
                route = np.where(frequent, 1 + (runs.text.view(np.uint64) % U(PARTS)).astype(np.int32), GROUP)
                yield _batch(RUN_SCHEMA, [runs.key, route.astype(np.int32), runs.text, runs.doc, runs.start, runs.count.astype(np.int32), (runs.anchor - runs.begin).astype(np.int32)])
                marks = runs.key[first[many]]
                if len(marks):
                    zero = np.zeros(len(marks), np.int64)
                    yield _batch(RUN_SCHEMA, [marks, zero.astype(np.int32), zero, zero - 1, zero, zero.astype(np.int32), zero.astype(np.int32)])
            if len(spans):
                zero = np.zeros(len(spans), np.int32)
                yield _batch(RUN_SCHEMA, [spans[:, 0], zero + PASSED, spans[:, 2], spans[:, 0], spans[:, 1], zero, zero])

    return run


def _sort_runs(depth: int):
    """Second pass over rows sorted by gram, route, text, document and start.

    Rows of count 0 in a gram's own group are marks.  Of a group that goes on in
    the next batch only the first rows of each text are held, and of a frequent
    one only the last of these.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, held_frequent = None, False

        def finish(rows: np.ndarray, was_frequent: bool, whole: bool):
            """Spans and runs of the rows; with them what to hold of the last group, if it is not whole."""
            passed = rows[:, 1] == PASSED
            kinds, docs, starts, stops = [np.zeros(passed.sum(), np.int64)], [rows[passed, 3]], [rows[passed, 4]], [rows[passed, 2]]
            rows = rows[~passed]
            keep, frequent_last = None, False
            if len(rows):
                new_group = np.concatenate([[True], np.any(rows[1:, :2] != rows[:-1, :2], axis=1)])
                new_text = new_group | np.concatenate([[True], rows[1:, 2] != rows[:-1, 2]])
                mark = rows[:, 5] == 0
                # a mark may share its text hash with a row; it is never a first one
                firsts = np.zeros(len(rows), bool)
                real = np.flatnonzero(~mark)
                text_no = np.cumsum(new_text)
                if len(real):
                    firsts[real[np.concatenate([[True], text_no[real][1:] != text_no[real][:-1]])]] = True
                group = np.cumsum(new_group) - 1
                size = np.bincount(group, weights=firsts).astype(np.int64)
                marked = np.bincount(group, weights=mark) > 0
                many = (rows[new_group, 1] > GROUP) | marked | (size >= FREQUENT)
                if was_frequent:
                    many[0] = True
                go_on = (many | (size > 1))[group] & firsts
                gone = ~firsts & ~mark
                if not whole:
                    last = group == group[-1]
                    frequent_last = bool(many[-1])
                    here = np.flatnonzero(last & firsts)
                    if frequent_last:
                        keep = rows[here[-1:]] if len(here) else rows[-1:]
                    else:
                        keep = rows[here]
                        go_on &= ~last
                if was_frequent and held is not None and len(held):
                    go_on[0] = False  # it went on with the batch before
                sel = np.flatnonzero(go_on)
                kinds += [np.zeros(gone.sum(), np.int64), np.where(many[group[sel]], MANY, FEW)]
                docs += [rows[gone, 3], rows[sel, 3]]
                starts += [rows[gone, 4], rows[sel, 4]]
                stops += [rows[gone, 4] + rows[gone, 5] + depth - 1, rows[sel, 4] + rows[sel, 5] + depth - 1]
            out = _batch(SPAN_SCHEMA, [np.concatenate(kinds).astype(np.int32), *(np.concatenate(c) for c in (docs, starts, stops))])
            return out, keep, frequent_last

        for batch in batches:
            if not batch.num_rows:
                continue
            rows = np.stack([c.to_numpy().astype(np.int64) for c in batch.columns], axis=1)
            same = held is not None and len(held) and np.array_equal(held[0, :2], rows[0, :2])
            if held is not None and len(held) and not same:
                if not held_frequent:
                    yield finish(held, False, True)[0]
                held, held_frequent = None, False
            if held is not None and len(held):
                rows = np.concatenate([held, rows])
            out, held, held_frequent = finish(rows, held_frequent, False)
            yield out
        if held is not None and len(held) and not held_frequent:
            yield finish(held, False, True)[0]

    return run


CONTEXT_ROW = "key long, part long, doc long, start long, ahead int, bytes binary"
CONTEXT_SCHEMA = pa.schema([("key", pa.int64()), ("part", pa.int64()), ("doc", pa.int64()), ("start", pa.int64()), ("ahead", pa.int32()), ("bytes", pa.binary())])


def _scan_contexts(depth: int, odd: Odd):
    """Of documents with the runs that go on, 2 * start (+ 1 for those of frequent grams): the bytes or the windows of these runs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        picks: dict[int, np.ndarray] = {}

        def noted() -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for doc, chosen in zip(batch.column(0).to_pylist(), batch.column(2), strict=True):
                    picks[doc] = chosen.values.to_numpy()
                yield batch

        for block in _blocks(noted(), depth):
            runs = Runs(block, depth, odd)
            docs, number = np.unique(runs.doc, return_inverse=True)
            wanted = [picks[d] | (i << 42) for i, d in enumerate(docs.tolist())]
            wanted = np.sort(np.concatenate([*wanted, np.zeros(0, np.int64)]))
            for done in {d for d, _, _ in block} - {block[-1][0]}:
                del picks[done]
            place = (number << 42) | (runs.start << 1)
            chosen = np.flatnonzero(np.isin(place, wanted))
            if len(chosen):
                data = runs.raw.tobytes()
                begin, stop = runs.begin[chosen], runs.begin[chosen] + runs.count[chosen] + depth - 1
                texts = [data[b:e] for b, e in zip(begin.tolist(), stop.tolist(), strict=True)]
                yield _batch(CONTEXT_SCHEMA, [runs.key[chosen], np.zeros(len(chosen), np.int64), runs.doc[chosen], runs.start[chosen], (runs.anchor - runs.begin)[chosen].astype(np.int32), texts])
            chosen = np.flatnonzero(np.isin(place | 1, wanted))
            if len(chosen):
                each = np.repeat(chosen, runs.count[chosen])
                step = np.arange(len(each)) - np.repeat(np.cumsum(runs.count[chosen]) - runs.count[chosen], runs.count[chosen])
                part = runs.window(runs.begin[each] + step).view(np.int64) | 1  # 0 is for the runs with bytes
                key, doc, start = runs.key[each], runs.doc[each], runs.start[each] + step
                order, new = _firsts(key, part, doc, start)
                sel = order[new]
                nulls = pa.nulls(len(sel), pa.binary())
                yield _batch(CONTEXT_SCHEMA, [key[sel], part[sel], doc[sel], start[sel], np.zeros(len(sel), np.int32), nulls])
                gone = order[~new]
                spans = _merged(np.stack([doc[gone], start[gone], start[gone] + depth], axis=1))
                if len(spans):
                    # on their way: part -2, which no window has; ahead is not read
                    nulls = pa.nulls(len(spans), pa.binary())
                    yield _batch(CONTEXT_SCHEMA, [spans[:, 2], np.full(len(spans), -2), spans[:, 0], spans[:, 1], np.zeros(len(spans), np.int32), nulls])

    return run


def radix_groups(flat: np.ndarray, at: np.ndarray, group: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """The suffixes at ``at`` that share their group and first ``depth`` bytes with another, and their new groups.

    Most significant digits first, eight bytes each; a pass sorts what is left by
    group and digit and drops the suffixes that are alone.
    """
    words = np.ndarray((len(flat) - 7,), ">u8", flat, 0, (1,))
    left = np.arange(len(at))
    for offset in [None, *range(0, depth - 8, 8), depth - 8]:
        digit = np.zeros(len(left), np.uint64) if offset is None else words[at[left] + offset].astype(np.uint64)
        order = np.lexsort((digit, group))
        group, digit, left = group[order], digit[order], left[order]
        new = np.ones(len(left), bool)
        new[1:] = (group[1:] != group[:-1]) | (digit[1:] != digit[:-1])
        group = np.cumsum(new)
        alone = new & np.append(new[1:], True)
        group, left = group[~alone], left[~alone]
        if not len(left):
            break
    return left, group


def _repeats_of(keys: np.ndarray, docs: np.ndarray, starts: np.ndarray, ahead: np.ndarray, texts: list[bytes], depth: int) -> np.ndarray:
    """Spans of the windows of runs, sorted by gram, that repeat an earlier window of their gram."""
    lengths = np.fromiter(map(len, texts), np.int64, len(texts))
    windows = lengths - depth + 1
    new = np.concatenate([[True], keys[1:] != keys[:-1]])
    gram = np.cumsum(new)
    # whole grams, about so many windows at a time
    part = np.cumsum(windows) // 1_000_000
    part = np.maximum.accumulate(part[np.flatnonzero(new)])[gram - 1]
    spans = [np.zeros((0, 3), np.int64)]
    for p in np.unique(part):
        low, high = np.searchsorted(part, p), np.searchsorted(part, p, side="right")
        flat = np.frombuffer(b"".join(texts[low:high]) + b"\0" * 8, np.uint8)
        base = np.cumsum(lengths[low:high]) - lengths[low:high]
        run = np.repeat(np.arange(high - low), windows[low:high])
        step = np.arange(len(run)) - np.repeat(np.cumsum(windows[low:high]) - windows[low:high], windows[low:high])
        # equal windows have their gram at one distance
        group = gram[low:high][run] * (1 << 20) + ahead[low:high][run] - step
        left, group = radix_groups(flat, base[run] + step, group, depth)
        doc, start = docs[low:high][run[left]], starts[low:high][run[left]] + step[left]
        order = np.lexsort((start, doc, group))
        again = order[1:][group[order][1:] == group[order][:-1]]
        spans.append(np.stack([doc[again], start[again], start[again] + depth], axis=1))
    return _merged(np.concatenate(spans))


def _sort_contexts(depth: int):
    """Third pass over rows sorted by gram, part, document and start."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple | None = None  # runs of the last gram
        last_window = (0, 0)

        def out(spans: np.ndarray) -> pa.RecordBatch:
            return _batch(SPAN_SCHEMA, [np.zeros(len(spans), np.int32), spans[:, 0], spans[:, 1], spans[:, 2]])

        for batch in batches:
            if not batch.num_rows:
                continue
            key, part, doc, start, ahead = (batch.column(i).to_numpy().astype(np.int64) for i in range(5))
            passed, runs = part == -2, part == 0
            windows = ~passed & ~runs
            if passed.any():
                yield out(np.stack([doc[passed], start[passed], key[passed]], axis=1))
            if windows.any():
                k, p, d, s = key[windows], part[windows], doc[windows], start[windows]
                again = np.concatenate([[(k[0], p[0]) == last_window], (k[1:] == k[:-1]) & (p[1:] == p[:-1])])
                last_window = (k[-1], p[-1])
                if again.any():
                    yield out(_merged(np.stack([d[again], s[again], s[again] + depth], axis=1)))
            if runs.any():
                texts = batch.column(5).filter(pa.array(runs)).to_pylist()
                now = (key[runs], doc[runs], start[runs], ahead[runs], texts)
                if held is not None:
                    now = (*(np.concatenate([h, c]) for h, c in zip(held[:4], now[:4], strict=True)), held[4] + now[4])
                cut = int(np.searchsorted(now[0], now[0][-1]))
                if cut:
                    yield out(_repeats_of(*(c[:cut] for c in now), depth))
                held = tuple(c[cut:] for c in now)
        if held is not None:
            yield out(_repeats_of(*held, depth))

    return run


def _cut_out(texts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in texts:
        rows = []
        for doc, text, spans in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
            data, spans = text.as_py().encode("utf-8", "surrogatepass"), spans.as_py()
            kept, at, n_spans, removed = [], 0, 0, 0
            stop = -1
            for packed in sorted(spans or ()):
                a, b = packed >> 32, packed & 0xFFFFFFFF
                if a > stop:
                    n_spans += 1
                    kept.append(data[at:a])
                b = max(b, stop)
                removed += b - max(a, stop)
                at = stop = b
            kept.append(data[at:])
            rows.append((doc, len(data), removed, n_spans, b"".join(kept)))
        yield pa.RecordBatch.from_arrays(
            [pa.array([r[i] for r in rows], pa.int64()) for i in range(4)] + [pa.array([r[4] for r in rows], pa.binary()), pa.array([hashlib.sha256(r[4]).hexdigest() for r in rows], pa.string())],
            names=["doc", "n_bytes", "n_removed", "n_spans", "kept", "kept_sha256"],
        )


def _unique_ids(docs: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame | None]:
    """``doc, text`` with ids that are unique and not null; if they had to be made, also ``doc, id``."""
    ids = docs.groupBy("id").agg(F.count(F.lit(1)).alias("n"))
    if not ids.where("n > 1 or id is null").limit(1).count():
        return docs.select(F.col("id").alias("doc"), "text"), None
    ordered = docs.sort(F.col("id").asc_nulls_last(), F.encode("text", "utf-8"))
    made = scratch.keep(ordered.select(F.monotonically_increasing_id().alias("doc"), "id", "text"))
    return made.select("doc", "text"), made.select("doc", "id")


def repeated_spans(texts: DataFrame, scratch: Scratch, depth: int = 100, seed: int | None = None) -> DataFrame:
    """``doc, start, stop``: byte spans, perhaps overlapping, that together cover every repeated window but the first of its kind.

    ``seed`` draws the hashes; the spans do not depend on it.
    """
    if depth < 2 * GRAM:
        raise ValueError(f"depth must be {2 * GRAM} or more")
    odd = multipliers(uuid.uuid4().int if seed is None else seed)
    order = ["key", "route", "text", "doc", "start"]
    runs = texts.mapInArrow(lean(_scan_runs(depth, odd)), RUN_ROW).repartition("key", "route").sortWithinPartitions(*order)
    second = scratch.keep(runs.mapInArrow(lean(_sort_runs(depth)), SPAN_ROW))
    # a document has a run for some thirty bytes at most
    going_on = second.where(F.col("kind") != SPAN).groupBy("doc").agg(F.collect_list(F.col("start") * 2 + (F.col("kind") == MANY).cast("long")).alias("picks"))
    contexts = texts.join(going_on, "doc").select("doc", "text", "picks").mapInArrow(lean(_scan_contexts(depth, odd)), CONTEXT_ROW)
    contexts = contexts.repartition("key", "part").sortWithinPartitions("key", "part", "doc", "start")
    third = contexts.mapInArrow(lean(_sort_contexts(depth)), SPAN_ROW)
    return second.where(F.col("kind") == SPAN).unionByName(third).select("doc", "start", "stop")


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", depth: int = 100) -> DataFrame:
    """One row per document: id, ``n_bytes``, ``n_removed``, ``n_spans``, ``kept`` (bytes), ``kept_sha256``."""
    scratch = Scratch(docs.sparkSession, "repeats")
    texts, ids = _unique_ids(docs.select(F.col(id_col).cast("long").alias("id"), text_of(text_col).alias("text")), scratch)
    spans = repeated_spans(texts, scratch, depth)
    packed = spans.groupBy("doc").agg(F.collect_list(F.shiftleft("start", 32) + F.col("stop")).alias("spans"))
    joined = texts.join(packed, "doc", "left").select("doc", "text", "spans")
    out = joined.mapInArrow(lean(_cut_out), "doc long, n_bytes long, n_removed long, n_spans long, kept binary, kept_sha256 string")
    if ids is not None:
        out = out.join(ids, "doc").withColumn("doc", F.col("id"))
    return out.select(F.col("doc").alias(id_col), "n_bytes", "n_removed", "n_spans", "kept", "kept_sha256")
