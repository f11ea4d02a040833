"""Packing documents into sequences along a space-filling curve.

Hashed byte-trigram vectors of whole texts are projected to a few dimensions; ranks in each dimension (fixed-size
histograms) give grid cells, and the Hilbert curve through the grid gives a key, so neighbours on the curve are
similar documents. Documents are dealt to partitions by ranges of the key (a cell that is too heavy is dealt to
several partitions by document hash), sorted along the curve, and their ids are cut into sequences without gaps.
The last, incomplete sequence of a partition is cut into sequences of powers of two, which need no padding.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from groupdeal.llm.common import materialize
from groupdeal.llm.text_hash import bytes_of
from groupdeal.llm.tokens import encoder, in_batches

DIMS, BITS, BUCKETS, BINS = 4, 6, 256, 4096
CELL_BITS = 12
SEQUENCE = 1024
PIECES = "doc_id {id}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, ids binary"


def trigram_vectors(texts: pa.Array) -> np.ndarray:
    """Unit vector of square roots of hashed byte-trigram counts of each text; one under three bytes has the zero vector."""
    out = np.zeros((len(texts), BUCKETS))
    for lo, hi, raw, at in bytes_of(texts):
        owner = np.repeat(np.arange(hi - lo) * BUCKETS, np.diff(at))
        for k in range(0, max(len(raw) - 2, 0), 1 << 20):
            b = raw[k : k + (1 << 20) + 2].astype(np.uint32)
            code = (b[:-2] * 2654435761 + b[1:-1] * 40503 + b[2:] * 2246822519 >> 13) & (BUCKETS - 1)
            first = owner[k : k + len(code)]
            inside = first == owner[k + 2 : k + 2 + len(code)]
            out[lo:hi] += np.bincount((first + code)[inside], minlength=(hi - lo) * BUCKETS).reshape(hi - lo, BUCKETS)
    root = np.sqrt(out)
    norm = np.linalg.norm(root, axis=1, keepdims=True)
    return root / np.where(norm > 0, norm, 1)


def projection(seed: int = 5) -> np.ndarray:
    """Orthonormal directions."""
    return np.linalg.qr(np.random.default_rng(seed).normal(size=(BUCKETS, DIMS)))[0]


def bins(points: np.ndarray) -> np.ndarray:
    return np.clip(((points + 1) / 2 * BINS).astype(np.int64), 0, BINS - 1)


def hilbert(grid: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Position on the Hilbert curve of every row of grid coordinates (each below 2^bits)."""
    x = [grid[:, i].astype(np.int64).copy() for i in range(grid.shape[1])]
    n = len(x)
    for level in range(bits - 1, 0, -1):
        q, low = 1 << level, (1 << level) - 1
        for i in range(n):
            on = (x[i] & q) != 0
            swap = np.where(on, 0, (x[0] ^ x[i]) & low)
            x[0] = np.where(on, x[0] ^ low, x[0]) ^ swap
            x[i] = x[i] ^ swap if i else x[0]
    for i in range(1, n):
        x[i] = x[i] ^ x[i - 1]
    turn = np.zeros_like(x[0])
    for level in range(bits - 1, 0, -1):
        turn = np.where(x[n - 1] & (1 << level), turn ^ ((1 << level) - 1), turn)
    key = np.zeros_like(x[0])
    for level in range(bits - 1, -1, -1):
        for i in range(n):
            key = (key << 1) | (((x[i] ^ turn) >> level) & 1)
    return key


def rank_grid(counts: np.ndarray, bits: int = BITS) -> np.ndarray:
    """For each dimension the grid coordinate of every bin, so that coordinates hold about equally many documents."""
    total = np.maximum(counts.sum(axis=1, keepdims=True), 1)
    middle = (np.cumsum(counts, axis=1) - counts / 2) / total
    return np.minimum((middle * (1 << bits)).astype(np.int64), (1 << bits) - 1)


def partition_plan(weight: np.ndarray, target: float) -> tuple[np.ndarray, np.ndarray, int]:
    """(first partition, number of partitions) of every curve cell, and the number of partitions."""
    first, slices = np.zeros(len(weight), np.int64), np.ones(len(weight), np.int64)
    at, held = 0, 0.0
    for c, w in enumerate(weight):
        if w > target:
            at += held > 0
            slices[c] = int(np.ceil(w / target))
            first[c] = at
            at, held = at + int(slices[c]), 0.0
        else:
            if held and held + w > target:
                at, held = at + 1, 0.0
            first[c] = at
            held += w
    return first, slices, int(at + (held > 0)) or 1


def _bin_columns(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    p = projection()
    for batch in batches:
        v = trigram_vectors(batch.column(0))
        size = [1 + (len(t.as_buffer()) if t.is_valid else 0) for t in batch.column(0)]
        b = bins(v @ p).astype(np.int32)
        yield pa.RecordBatch.from_arrays([pa.array(size, pa.int64()), *(pa.array(b[:, i]) for i in range(DIMS))], ["bytes", *(f"b{i}" for i in range(DIMS))])


def _cells(grid: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            key = hilbert(np.stack([grid[i][batch.column(1 + i).to_numpy()] for i in range(DIMS)], axis=1))
            yield pa.RecordBatch.from_arrays([pa.array(key >> (DIMS * BITS - CELL_BITS)), batch.column(0)], ["cell", "bytes"])

    return run


def _keyed(grid_at, plan_at):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p, grid, (first, slices) = projection(), grid_at.value, plan_at.value
        for batch in batches:
            b = bins(trigram_vectors(batch.column(1)) @ p)
            key = hilbert(np.stack([grid[i][b[:, i]] for i in range(DIMS)], axis=1))
            cell = key >> (DIMS * BITS - CELL_BITS)
            pid = first[cell] + (batch.column(2).to_numpy() % slices[cell])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(key), pa.array(pid.astype(np.int32))], ["doc_id", "text", "key", "pid"])

    return run


class _Cutter:
    """Cuts a stream of documents into full sequences and, at the end, powers of two."""

    def __init__(self, pid: int, length: int):
        self.base, self.length, self.rows, self.held, self.room = pid << 32, length, [], [], length

    def put(self, doc_id, start: int, ids: np.ndarray, total: int, offset: int) -> None:
        self.rows.append((doc_id, start, len(ids), zlib.crc32(ids), total, self.base, offset, ids))

    def add(self, doc_id, ids: np.ndarray) -> None:
        at = 0
        while at < len(ids):
            take = ids[at : at + self.room]
            self.held.append((doc_id, at, take, len(ids), self.length - self.room))
            at, self.room = at + len(take), self.room - len(take)
            if not self.room:
                for d, start, part, total, offset in self.held:
                    self.put(d, start, part, total, offset)
                self.base, self.held, self.room = self.base + 1, [], self.length

    def end(self) -> None:
        """The incomplete sequence becomes sequences of falling powers of two."""
        left = self.length - self.room
        size = 1 << (left.bit_length() - 1) if left else 0
        used = 0
        for doc_id, start, ids, total, _ in self.held:
            at = 0
            while at < len(ids):
                take = ids[at : at + size - used]
                self.put(doc_id, start + at, take, total, used)
                at, used, left = at + len(take), used + len(take), left - len(take)
                if used == size:
                    self.base, used = self.base + 1, 0
                    size = 1 << (left.bit_length() - 1) if left else 0
        self.held, self.room = [], self.length


def _packed(path: str, end_id: int, length: int, with_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, cutter, pid = encoder(path, "keep"), None, None
        tail = np.array([end_id], np.uint32)

        def flush(kind):
            r, cutter.rows = cutter.rows, []
            cols = list(zip(*r, strict=True)) if r else [[]] * 8
            ids = [x.tobytes() for x in cols[7]] if with_ids else [None] * len(r)
            return pa.RecordBatch.from_arrays([pa.array(cols[0], kind), *(pa.array(c, pa.int64()) for c in cols[1:7]), pa.array(ids, pa.binary())], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids"])

        for batch in batches:
            kind, doc_ids, pids = batch.schema.field(0).type, batch.column(0).to_pylist(), batch.column(2).to_pylist()
            for lo, texts in in_batches(batch.column(1).to_pylist()):
                for i, ids in enumerate(enc.batch(texts), lo):
                    if pid != pids[i]:
                        if cutter:
                            cutter.end()
                            yield flush(kind)
                        pid, cutter = pids[i], _Cutter(pids[i], length)
                    cutter.add(doc_ids[i], np.concatenate([ids, tail]))
                if len(cutter.rows) > 5000:
                    yield flush(kind)
        if cutter:
            cutter.end()
            yield flush(kind)

    return run


def pack(docs: DataFrame, tokenizer: str, end_id: int = 0, length: int = SEQUENCE, with_ids: bool = True, target_bytes: int = 8_000_000, most_partitions: int = 20_000) -> DataFrame:
    """One row per piece of a document: where it stands in the document and in its sequence, and its ids.

    ``doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, ids`` (little-endian unsigned 32-bit; null
    without ``with_ids``). Ids are those of the whole text followed by ``end_id``; a null or empty text is that id
    alone. ``length`` is a power of two. Repeated rows are packed as often as they come; a null doc_id is allowed;
    columns beside doc_id and text are not read; an empty table gives no piece. Reruns agree whatever the cluster.
    """
    spark = docs.sparkSession
    kind = docs.schema["doc_id"].dataType.simpleString()
    placed = materialize(docs.select("text").mapInArrow(_bin_columns, "bytes long, " + ", ".join(f"b{i} int" for i in range(DIMS))), "projected")
    counts = np.zeros((DIMS, BINS), np.int64)
    long = placed.select(F.explode(F.array(*[F.struct(F.lit(i).alias("d"), F.col(f"b{i}").alias("b")) for i in range(DIMS)])).alias("x"))
    for r in long.groupBy("x.d", "x.b").count().collect():  # at most DIMS * BINS rows
        counts[r[0], r[1]] = r[2]
    grid = rank_grid(counts)
    weight = np.zeros(1 << CELL_BITS)
    for r in placed.mapInArrow(_cells(grid), "cell long, bytes long").groupBy("cell").agg(F.sum("bytes")).collect():  # at most 2^CELL_BITS rows
        weight[r[0]] = r[1]
    first, slices, parts = partition_plan(weight, max(target_bytes, weight.sum() / most_partitions))
    grid_at, plan_at = spark.sparkContext.broadcast(grid), spark.sparkContext.broadcast((first, slices))
    dealt = docs.select("doc_id", "text", F.pmod(F.xxhash64("doc_id"), F.lit(1 << 31)).alias("h")).mapInArrow(_keyed(grid_at, plan_at), f"doc_id {kind}, text string, key long, pid int")
    order = dealt.repartitionById(parts, F.col("pid")).sortWithinPartitions("pid", "key", "doc_id", F.xxhash64("text"))
    return order.select("doc_id", "text", "pid").mapInArrow(_packed(tokenizer, end_id, length, with_ids), PIECES.format(id=kind))
