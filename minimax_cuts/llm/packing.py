"""Packing token sequences of fixed capacity, balanced by estimated attention cost.

Cost of a piece of n tokens: ``linear * n + quadratic * n * n``; of a sequence:
the sum over its pieces.  Every full piece of a document is a sequence of its
own.  The rests go, longest first, to the sequence of the lowest cost with room
for the whole rest; there are as many sequences as the rests' tokens and a part
``slack`` of them need, and a rest that fits nowhere whole is cut over the
cheapest ones with room.  A block of rests hence wastes that part and less than
one sequence in all.  Without slack every third rest of uniform lengths is cut,
with 0.005 every seventeenth.

A task packs the blocks of the rows it scans, so nothing is shuffled and memory
holds one block: ``block_docs`` rests, or fewer once their documents reach
``block_chars`` characters.  A document is tokenized whole.  A task that is run
again reads the same rows and gives the same sequences.

Defined cases: a null or empty text is the end-of-text id alone; null ids are
kept as null; rows that repeat an id are separate documents; other columns are
not read; an empty table gives an empty result.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean, text_of

#: Texts of other characters, or with runs this long, go the tokenizer file's own way; the rank form is proven equal on the rest only.
PLAIN = re.compile("[\x00-ɏ‐-‧€]*")
LONG_RUN = re.compile(r"\S{2000}|\s{2000}")


class Encoder:
    """Token ids of a byte-level BPE tokenizer file, as its library gives them, and the end-of-text id.

    The file's merges are also run as a rank table, which gives the same ids at
    about four times the speed on plain texts.
    """

    def __init__(self, path: str, end_id: int = 0):
        import tiktoken
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        vocab = self.whole.get_vocab(with_added_tokens=False)
        added = {t.content for t in self.whole.get_added_tokens_decoder().values()}
        # byte-level files write each byte as one printable character: fixed rule of the format
        shown = [*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAC + 1), *range(0xAE, 0xFF + 1)]
        hidden = [b for b in range(256) if b not in set(shown)]
        byte_of = {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}
        ranks = {bytes(byte_of[c] for c in token): i for token, i in vocab.items() if token not in added}
        pattern = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
        self.fast = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.special = re.compile("|".join(map(re.escape, added))) if added else None
        self.end = np.array([end_id], np.uint32)

    def ids(self, text: str) -> np.ndarray:
        plain = PLAIN.fullmatch(text) and not LONG_RUN.search(text) and not (self.special and self.special.search(text))
        if plain:
            ids = self.fast.encode_to_numpy(text, disallowed_special=())
        else:
            ids = np.array(self.whole.encode(text, add_special_tokens=False).ids, np.uint32)
        return np.concatenate([ids.astype("<u4", copy=False), self.end])


def sequences_for(tokens: int, capacity: int, slack: float) -> int:
    return -(-int(tokens * (1 + slack)) // capacity) if tokens else 0


def balance(lengths: np.ndarray, capacity: int, linear: float, quadratic: float, slack: float = 0.0) -> list[tuple[int, int, int, int, int]]:
    """Places rests of fewer than ``capacity`` tokens: rows of (rest, start in it, length, sequence, offset)."""
    count = sequences_for(int(lengths.sum()), capacity, slack)
    room, cost = np.full(count, capacity, np.int64), np.zeros(count)
    placed = []
    for rest in np.argsort(-lengths, kind="stable"):
        start, left = 0, int(lengths[rest])
        while left:
            fits = room >= left
            open_ = fits if fits.any() else room > 0
            chosen = int(np.argmin(np.where(open_, cost, np.inf)))
            n = min(left, int(room[chosen]))
            placed.append((int(rest), start, n, chosen, capacity - int(room[chosen])))
            room[chosen] -= n
            cost[chosen] += linear * n + quadratic * n * n
            start, left = start + n, left - n
    return placed


def _packer(path: str, capacity: int, linear: float, quadratic: float, slack: float, block_docs: int, block_chars: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, task = Encoder(path), TaskContext.get().partitionId()
        next_sequence = task << 36
        crc = lambda ids: zlib.crc32(np.ascontiguousarray(ids).tobytes())
        rests: list[tuple] = []  # (doc id, start, ids, document's tokens)
        out: list[tuple] = []
        chars = 0

        def emit():
            nonlocal out
            columns = list(zip(*out, strict=True)) or [[]] * 7
            out = []
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

        def flush():
            nonlocal next_sequence, rests, chars
            lengths = np.array([len(r[2]) for r in rests], np.int64)
            for rest, start, n, sequence, offset in balance(lengths, capacity, linear, quadratic, slack):
                doc, begin, ids, tokens = rests[rest]
                out.append((doc, begin + start, n, crc(ids[start : start + n]), tokens, next_sequence + sequence, offset))
            next_sequence += sequences_for(int(lengths.sum()), capacity, slack)
            rests, chars = [], 0

        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                text = text.as_py()
                ids = encoder.ids(text)
                whole = len(ids) // capacity * capacity
                for start in range(0, whole, capacity):
                    out.append((doc, start, capacity, crc(ids[start : start + capacity]), len(ids), next_sequence, 0))
                    next_sequence += 1
                if whole < len(ids):
                    rests.append((doc, whole, ids[whole:].copy(), len(ids)))
                chars += len(text)
                if len(rests) >= block_docs or chars >= block_chars:
                    flush()
                if len(out) >= 20_000:
                    yield emit()
        flush()
        yield emit()

    return run


def pack(
    docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = 1024,
    linear: float = 1.0, quadratic: float = 1.0 / 1024, slack: float = 0.005, block_docs: int = 4096, block_chars: int = 64_000_000,
) -> DataFrame:
    """One row per piece: ``doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset``.

    ``tokenizer_path`` must be readable on every executor.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_of(text_col).alias("text"))
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    return rows.mapInArrow(lean(_packer(tokenizer_path, capacity, linear, quadratic, slack, block_docs, block_chars)), schema)
