"""Packing token sequences: first-fit decreasing over a tournament tree of bin capacities.

A document's ids are followed by the end id. It is cut into pieces of CAPACITY ids and a rest;
a full piece is a sequence of its own. Rests are dealt to randomised groups of about GROUP
documents by a hash of their id, content and place in their task, so rows under one id are spread as well, and
equal rows too; each group is packed on its own, longest piece first, into the first bin that has room, which
a tournament tree over the bins' free space finds in log(bins) steps. Only piece lengths travel; ids stay where they were made.

Null texts are empty and hold the end id alone. Repeated rows are documents of their own.
Empty tables give empty results; extra columns are ignored, whatever their names. Ties in length go by doc_id, then
start. A piece never exceeds CAPACITY, so very long texts only make more pieces. A null doc_id stays null.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

from detour.llm.textkernel import release_memory
from detour.llm.wordbpe import BatchTokenizer

CAPACITY = 4096
GROUP = 2048
END_ID = 2
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, nth long"
#: Texts are tokenized in runs of about this many bytes.
CHUNK_BYTES = 8 << 20


class TournamentTree:
    """Free space of bins as a max-tree; ``place`` puts a length into the first bin with room."""

    def __init__(self, bins: int, capacity: int):
        self.size = 1 << max(0, (bins - 1).bit_length())
        self.best = [capacity] * (2 * self.size)
        self.capacity = capacity

    def place(self, length: int) -> tuple[int, int]:
        """(bin, offset in it)"""
        best, node = self.best, 1
        if best[1] < length:
            raise ValueError("no bin has room")
        while node < self.size:
            node *= 2
            if best[node] < length:
                node += 1
        offset = self.capacity - best[node]
        best[node] -= length
        found = node - self.size
        while node > 1:
            node //= 2
            a, b = best[2 * node], best[2 * node + 1]
            best[node] = a if a >= b else b
        return found, offset


def first_fit_decreasing(lengths, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray]:
    """Bins and offsets for lengths; equal lengths keep their order."""
    lengths = np.asarray(lengths, np.int64)
    order = np.argsort(-lengths, kind="stable")
    bins, offsets = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    # first fit never opens more than twice the bins that the sum needs, plus one
    tree = TournamentTree(max(1, min(len(lengths), int(2 * lengths.sum() // capacity) + 2)), capacity)
    for k in order.tolist():
        bins[k], offsets[k] = tree.place(int(lengths[k]))
    return bins, offsets


def _spans(sizes: np.ndarray, limit: int = CHUNK_BYTES):
    """Runs of rows of about ``limit`` bytes; a larger row is a run of its own."""
    lo, held = 0, 0
    for k, n in enumerate(sizes.tolist()):
        if held and held + n > limit:
            yield lo, k
            lo, held = k, 0
        held += n
    if lo < len(sizes):
        yield lo, len(sizes)


def _pieces(path: str, capacity: int, end_id: int):
    def run(batches):
        tok = BatchTokenizer(path)
        tail = np.array([end_id], "<u4").tobytes()
        nth = 0
        for batch in batches:
            texts = pc.fill_null(batch.column(1), "")
            docs = batch.column(0).to_pylist()
            rows: list[list[int]] = [[], [], [], [], [], []]
            for lo, hi in _spans(pc.binary_length(texts).to_numpy()):
                ids, edge = tok.encode(texts.slice(lo, hi - lo))
                raw, edge = ids.astype("<u4", copy=False).tobytes(), edge.tolist()
                for k in range(hi - lo):
                    enc = raw[4 * edge[k]: 4 * edge[k + 1]] + tail
                    total = len(enc) // 4
                    for start in range(0, total, capacity):
                        part = enc[4 * start: 4 * (start + capacity)]
                        for r, v in zip(rows, (docs[lo + k], start, len(part) // 4, zlib.crc32(part), total, nth)):
                            r.append(v)
                    nth += 1
            yield pa.RecordBatch.from_arrays([pa.array(r, pa.int64()) for r in rows], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "nth"])
        release_memory()

    return run


def _pack(capacity: int):
    def run(key, table):
        table = table.sort_by([("length", "descending"), ("doc_id", "ascending"), ("start", "ascending"), ("ids_crc32", "ascending"), ("nth", "ascending")])
        bins, offsets = first_fit_decreasing(table.column("length").to_numpy(), capacity)
        seq = bins + (key[0].as_py() << 32)
        return table.drop(["grp", "nth"]).append_column("sequence_id", pa.array(seq)).append_column("offset", pa.array(offsets))

    return run


def pieces(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """Pieces of all documents: doc_id, start, length, ids_crc32, doc_tokens, and nth, the document's place in its task."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(_pieces(tokenizer_path, capacity, end_id), PIECES)


def pack(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, group: int = GROUP, end_id: int = END_ID) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset for every piece."""
    groups = max(1, -(-docs.count() // group))
    rows = pieces(docs, tokenizer_path, capacity, end_id).withColumn("grp", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32", "nth"), F.lit(groups)))
    out = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    return rows.groupBy("grp").applyInArrow(_pack(capacity), out)
