"""Embedding near-duplicates by spherical-cap filters with structured product codes.

Vectors are rotated by sign flips and Hadamard transforms and cut into blocks; in every block the codewords are the
axes and their negatives. A filter is one codeword per block, so a few small codes make very many directions, and a
vector is list-decoded to all filters whose cap it lies in: partial sums are extended block by block and dropped
once even the best remaining codewords cannot reach the threshold. Vectors that share a label and a filter are
compared exactly; a pair is counted by the smallest filter that both exceed. Equal vectors are one class and are
expanded only in the counts. Large filters are cut into blocks of rows and every pair of blocks is a task of its own.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from groupdeal.llm.common import connected_components, materialize

BLOCK_ROWS = 512
#: Blocks and repeats of the code, at every size: many sharp caps keep filters small, and repeats in independent
#: directions keep pairs without a common filter rare.
SHAPE = (4, 12)
#: Filters that a vector exceeds on average, by the normal law; small dimensions have shorter tails.
FILTERS_EACH = 120.0


def hadamard(n: int) -> np.ndarray:
    h = np.ones((1, 1))
    while len(h) < n:
        h = np.block([[h, h], [h, -h]])
    return h / math.sqrt(n)


class ProductCode:
    """Product code over ``blocks`` blocks of ``dim`` coordinates (padded to a power of two), repeated ``repeats`` times."""

    def __init__(self, dim: int, blocks: int, repeats: int, each: float = FILTERS_EACH, seed: int = 3):
        self.width = 1 << max(math.ceil(math.log2(max(dim, 1))), int(math.log2(blocks)))
        self.dim, self.blocks, self.repeats = dim, blocks, repeats
        rng = np.random.default_rng([seed, dim])
        self.turns = []
        for _ in range(repeats):
            turn = np.eye(self.width)
            for _ in range(2):
                turn = (turn * rng.choice([-1.0, 1.0], self.width)) @ hadamard(self.width)
            self.turns.append(turn)
        self.size = 2 * self.width // blocks
        self.count = self.size**blocks
        probe = rng.normal(size=(400, self.width))
        probe /= np.linalg.norm(probe, axis=1, keepdims=True)
        # threshold: quantile of the direction scores of random unit vectors, from the block score distribution
        scores = self._block_scores(probe @ self.turns[0])
        picks = rng.integers(0, self.size, (blocks, 2000))
        sums = sum(scores[:, b][:, picks[b]] for b in range(blocks)).ravel()
        spread = sums.std()
        self.threshold = spread * _normal_tail(min(each / (repeats * self.count), 0.3))

    def _block_scores(self, turned: np.ndarray) -> np.ndarray:
        part = turned.reshape(len(turned), self.blocks, -1)
        return np.concatenate([part, -part], axis=2)

    def decode(self, unit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, filter) of every cap that a row of unit vectors lies in; every row gets its best filter at least."""
        x = np.zeros((len(unit), self.width))
        x[:, : self.dim] = unit
        rows, codes = [], []
        for rep, turn in enumerate(self.turns):
            s = self._block_scores(x @ turn)
            top = s.max(axis=2)
            need = np.minimum(self.threshold, top.sum(axis=1) - 1e-9)
            row, code, total = np.arange(len(x)), np.zeros(len(x), np.int64), np.zeros(len(x))
            for b in range(self.blocks):
                rest = top[:, b + 1 :].sum(axis=1)
                t = total[:, None] + s[row, b]
                i, c = np.nonzero(t + rest[row][:, None] >= need[row][:, None])
                row, code, total = row[i], code[i] * self.size + c, t[i, c]
            rows.append(row)
            codes.append(code + rep * self.count)
        return np.concatenate(rows), np.concatenate(codes)


def _normal_tail(p: float) -> float:
    """z with P(N > z) = p, by bisection."""
    lo, hi = 0.0, 12.0
    for _ in range(60):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if math.erfc(mid / math.sqrt(2)) / 2 > p else (lo, mid)
    return lo


def _classes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Digest and raw bytes of every vector that can be compared."""
    for batch in batches:
        single = batch.schema.field(2).type.value_type == pa.float32()
        out = []
        for vec_id, label, v in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            if vec_id is None or label is None or not v.is_valid or v.values is None or not len(v.values) or v.values.null_count:
                continue
            x = v.values.to_numpy(zero_copy_only=False).astype(np.float32 if single else np.float64) + 0.0
            if not np.isfinite(x).all() or not x.any() or not np.isfinite(np.dot(x.astype(np.float64), x.astype(np.float64))):
                continue
            d = hashlib.blake2b(x.tobytes(), digest_size=16).digest()
            out.append((vec_id, label, len(x), int.from_bytes(d[:8], "little", signed=True), int.from_bytes(d[8:], "little", signed=True), x.tobytes()))
        cols = list(zip(*out, strict=True)) or [[]] * 6
        yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], batch.schema.field(1).type), pa.array(cols[2], pa.int32()), pa.array(cols[3], pa.int64()), pa.array(cols[4], pa.int64()), pa.array(cols[5], pa.binary())], ["vec_id", "label", "dim", "d1", "d2", "raw"])


def _units(raw: list[bytes], dim: int) -> np.ndarray:
    x = np.frombuffer(b"".join(raw), np.float32 if len(raw[0]) == 4 * dim else np.float64).reshape(len(raw), dim).astype(np.float64)
    x /= np.abs(x).max(axis=1, keepdims=True)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _filters(blocks: int, repeats: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes: dict[int, ProductCode] = {}
        for batch in batches:
            dims, raws = batch.column(1).to_numpy(), batch.column(2).to_pylist()
            lists: list[bytes] = [b""] * len(raws)
            for dim in np.unique(dims):
                at = np.flatnonzero(dims == dim)
                code = codes.setdefault(int(dim), ProductCode(int(dim), blocks, repeats))
                for lo in range(0, len(at), 500):
                    part = at[lo : lo + 500]
                    row, f = code.decode(_units([raws[i] for i in part], int(dim)))
                    order = np.lexsort((f, row))
                    ends = np.searchsorted(row[order], np.arange(len(part) + 1))
                    for k, i in enumerate(part):
                        lists[i] = f[order[ends[k] : ends[k + 1]]].tobytes()
            found = [np.frombuffer(x, np.int64).tolist() for x in lists]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.list_(pa.int64())), pa.array(lists, pa.binary())], ["rep", "filters", "filter_bytes"])

    return run


def _compare(threshold: float):
    """Rows sorted by task; a task's rows are compared block against block, its own pairs counted and joined."""

    def task(key: tuple, rows: list[tuple]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray] | None:
        _, dim, own, one, two = key
        ids, size = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
        u = _units([r[2] for r in rows], dim)
        side = np.array([r[4] for r in rows])
        near = u @ u.T >= threshold
        near &= (side[:, None] < side[None, :]) if one < two else (ids[:, None] < ids[None, :])
        if not near.any():
            return None
        lists = [np.frombuffer(r[3], np.int64) for r in rows]
        every = np.concatenate(lists)
        row = np.repeat(np.arange(len(rows)), [len(x) for x in lists])
        low = every < own
        used, col = np.unique(every[low], return_inverse=True)
        if len(used):
            held = np.zeros((len(rows), len(used)), np.float32)
            held[row[low], col] = 1
            near &= (held @ held.T) == 0
        near |= near.T
        links = near @ size
        if not links.any():
            return None
        lab = np.arange(len(rows))
        while True:
            new = np.minimum(lab, np.where(near, lab[None, :], len(rows)).min(axis=1))
            new = new[new]
            if (new == lab).all():
                break
            lab = new
        at = np.flatnonzero(links)
        return ids[at], links[at], ids[at], ids[lab[at]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, rows = None, []

        def flush(results):
            a, n, _, c = (np.concatenate(x) for x in zip(*results, strict=True))
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(n.astype(np.int64)), pa.array(c, pa.int64())], ["rep", "links", "low"])

        results, held = [], 0
        for batch in batches:
            cols = [batch.column(i).to_pylist() for i in range(10)]
            for r in zip(*cols, strict=True):
                if r[:5] != key:
                    if len(rows) > 1 and (x := task(key, rows)):
                        results.append(x)
                        held += len(x[0])
                    key, rows = r[:5], []
                rows.append(r[5:])
            if held > 50_000:
                yield flush(results)
                results, held = [], 0
        if len(rows) > 1 and (x := task(key, rows)):
            results.append(x)
        if results:
            yield flush(results)

    return run


def linked_vectors(vectors: DataFrame, threshold: float = 0.98, shape: tuple[int, int] | None = None) -> DataFrame:
    """``vec_id, n_links, component_id, kept`` of every row of ``vectors(vec_id, embedding, label)``.

    Links join vectors of equal label and length with cosine of at least ``threshold``. Null labels, null or zero
    vectors and those with null or non-finite components link with nothing: no links, their own component, kept.
    Equal vectors link with each other and share their links. Rows with a null vec_id come back with no links and a
    null component. Rows that repeat a vec_id count as vectors of their own. Other columns are not read.
    """
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "label", "embedding")
    kind = v.schema["label"].dataType.simpleString()
    usable = materialize(v.mapInArrow(_classes, f"vec_id long, label {kind}, dim int, d1 long, d2 long, raw binary"), "vectors")
    keys = ["label", "dim", "d1", "d2"]
    classes = materialize(usable.groupBy(*keys).agg(F.min("vec_id").alias("rep"), F.count("*").alias("size"), F.first("raw").alias("raw")), "vector-classes")
    blocks, repeats = shape or SHAPE
    decoded = materialize(classes.select("rep", "dim", "raw").mapInArrow(_filters(blocks, repeats), "rep long, filters array<long>, filter_bytes binary"), "filters")
    met = decoded.select("rep", F.explode("filters").alias("filter")).join(classes.select("rep", "label", "dim"), "rep")
    crowd = met.groupBy("label", "dim", "filter").count().where("count > 1").withColumn("nb", F.ceil(F.col("count") / BLOCK_ROWS).cast("int"))
    dealt = met.join(crowd, ["label", "dim", "filter"]).withColumn("side", F.pmod(F.xxhash64("rep"), F.col("nb")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.expr("sequence(0, nb - 1)"))).select("label", "dim", "filter", F.least("side", "other").alias("one"), F.greatest("side", "other").alias("two"), "rep", "side")
    full = dealt.join(classes.select("rep", "size", "raw"), "rep").join(decoded.select("rep", "filter_bytes"), "rep")
    task = ["label", "dim", "filter", "one", "two"]
    found = full.select(*task, "rep", "size", "raw", "filter_bytes", "side").repartition(*task).sortWithinPartitions(*task)
    pairs = materialize(found.mapInArrow(_compare(threshold), "rep long, links long, low long"), "vector-links")
    counts = pairs.groupBy("rep").agg(F.sum("links").alias("links"))
    parts = connected_components(pairs.select(F.col("rep").alias("a"), F.col("low").alias("b")))
    known = classes.join(counts, "rep", "left").join(parts.withColumnRenamed("node", "rep"), "rep", "left")
    known = known.select(*keys, (F.coalesce("links", F.lit(0)) + F.col("size") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    by_vec = usable.select("vec_id", *keys).join(known, keys).select(F.col("vec_id").alias("_v"), "n_links", "component_id")
    by_vec = by_vec.groupBy("_v").agg(F.max("n_links").alias("n_links"), F.min("component_id").alias("component_id"))
    out = v.select("vec_id").join(by_vec, F.col("vec_id") == F.col("_v"), "left")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id")).withColumn("kept", F.col("vec_id") == F.col("component_id"))
