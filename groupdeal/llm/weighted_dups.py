"""Near-duplicates by consistent weighted sampling over TF-IDF word shingles.

1. Corpus pass: how many documents hold a shingle of each of 2^18 hash cells (one distributed count; the table of
   shares that workers get has a fixed size).
2. Signature pass: improved consistent weighted samples of every whole text, banded.
3. Buckets are resolved by stars on ever finer buckets, then all pairs that these leave in different components are
   compared block against block, see ``resolve_buckets``; each examined pair is verified by the weighted Jaccard
   similarity of the whole texts.
4. Linked texts form components; copies of a text share its class.

IDF is damped to the range [1, 1 + IDF_SPAN]: shingles of a large group of near copies are frequent, and full IDF
would let their few rare differences outweigh all they share. A pair of plain Jaccard J keeps a weighted similarity
of at least J / (J + (1 - J) * (1 + IDF_SPAN)).
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from groupdeal.llm.common import connected_components, keep_columns, materialize
from groupdeal.llm.text_hash import bytes_of, splitmix, text_hashes

CELL_BITS, IDF_SPAN, COMMON_SHARE = 18, 0.2, 0.01
BANDS, ROWS = 12, 4
TABLE_BITS, LEVELS, TF_TOP = 14, 8, 3
#: Members up to which a bucket is compared pair by pair; a larger one is compared by stars on finer buckets.
SMALL = 12
#: Further bands that split a crowded bucket, level by level; each first step is tried on its own.
STEPS = ((1, 2, 3), (4, 5), (6, 7, 8, 9, 10, 11))
#: Shares of the ids from which crowded buckets take a second centre, one share a band.
CENTRES = 12
#: Members of a star that one task compares.
STAR_ROWS = 512
#: Members of a block in the exact comparison of what the stars leave apart, and shingles that it holds at once.
BLOCK_ROWS, BLOCK_SHINGLES = 256, 4096
#: What rounding may take from a similarity of a block; pairs that near the threshold are computed again.
BLOCK_MARGIN = 1e-3
RESULT = {"class_id", "kept"}
_MIX = np.uint64(0x9E3779B97F4A7C15)
_STEP = np.uint64(0x100000001B3)


def shingles_of(h: np.ndarray, n: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of ``size`` words inside texts of ``n`` words each (``h``: word hashes, text after text), and
    the number of runs of each text; a shorter text is one run."""
    last = np.cumsum(n)
    first = last - n
    out, runs = np.empty(0, np.uint64), np.maximum(n - size + 1, 0)
    if len(h) >= size:
        m = len(h) - size + 1
        x = np.zeros(m, np.uint64)
        for j in range(size):
            x = x * _STEP + h[j : m + j]
        inside = np.zeros(m + 1, np.int64)
        full = np.flatnonzero(runs)
        np.add.at(inside, first[full], 1)
        np.add.at(inside, first[full] + runs[full], -1)
        out = splitmix(x[np.cumsum(inside[:-1]) > 0])
    short = np.flatnonzero((n > 0) & (n < size))
    if len(short):
        one = np.empty(len(short), np.uint64)
        for i, d in enumerate(short):
            x = np.uint64(n[d])
            for w in h[first[d] : last[d]]:
                x = np.uint64((int(x) * int(_STEP) + int(w)) & 0xFFFFFFFFFFFFFFFF)
            one[i] = x
        out = np.insert(out, np.cumsum(runs)[short], splitmix(one))
        runs[short] = 1
    return out, runs


def cells(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(64 - CELL_BITS)).astype(np.int64)


def idf_by_cell(counts: np.ndarray, n_docs: int) -> np.ndarray:
    """Damped IDF of every cell; shares below ``COMMON_SHARE`` have the full weight."""
    share = np.maximum(counts, 1) / max(n_docs, 1)
    return 1 + IDF_SPAN * np.clip(np.log(1 / np.minimum(share, 1)) / math.log(1 / COMMON_SHARE), 0, 1)


def level_of(idf: np.ndarray) -> np.ndarray:
    """IDF weights are held in ``LEVELS`` steps, so that samples come from fixed tables."""
    return np.rint((idf - 1) / IDF_SPAN * (LEVELS - 1)).astype(np.int64)


def distinct(h: np.ndarray, runs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Per text its distinct shingles, ascending, with their counts; and how many each text has."""
    end = np.cumsum(runs)
    s = h.copy()
    for lo, hi in zip(end - runs, end, strict=True):
        s[lo:hi].sort()
    new = np.ones(len(s), bool)
    new[1:] = s[1:] != s[:-1]
    new[(end - runs)[runs > 0]] = True
    at = np.flatnonzero(new)
    return s[at], np.diff(np.append(at, len(s))), np.diff(np.searchsorted(at, np.append(0, end)))


def weights(tf: np.ndarray, level: np.ndarray) -> np.ndarray:
    return tf * (1 + IDF_SPAN * level / (LEVELS - 1))


class Sampler:
    """Improved consistent weighted sampling with the random draws of a shingle taken from tables by its hash.

    For each of K samples a shingle picks one of 2^TABLE_BITS fixed draws (r, c ~ Gamma(2, 1), beta ~ U(0, 1)).
    The tables are pre-evaluated for every weight with a small count; larger counts are evaluated directly.
    """

    def __init__(self, samples: int, seed: int = 7):
        rng = np.random.default_rng(seed)
        n = 1 << TABLE_BITS
        self.k = samples
        self.mult = rng.integers(1, 1 << 62, samples, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.r, self.c, self.beta = rng.gamma(2, 1, (samples, n)), rng.gamma(2, 1, (samples, n)), rng.random((samples, n))
        steps = weights(*(x.ravel() for x in np.meshgrid(np.arange(1, TF_TOP + 1), np.arange(LEVELS), indexing="ij")))
        self.tables = [self.score(k, np.arange(n)[None, :], np.log(steps)[:, None])[0].astype(np.float32).ravel() for k in range(samples)]

    def score(self, k: int, draw: np.ndarray, lnw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """ln a and the step t of each element."""
        r, beta = self.r[k, draw], self.beta[k, draw]
        t = np.floor(lnw / r + beta)
        return np.log(self.c[k, draw]) - r * (t - beta) - r, t

    def signatures(self, s: np.ndarray, tf: np.ndarray, level: np.ndarray, n: np.ndarray) -> np.ndarray:
        """A row of samples for each text of ``n`` > 0 distinct shingles; of equal minima the smallest shingle wins."""
        base = (((np.minimum(tf, TF_TOP) - 1) * LEVELS + level) << TABLE_BITS).astype(np.uint64)
        lnw = np.log(weights(tf, level))
        high = np.flatnonzero(tf > TF_TOP)
        first = np.cumsum(n) - n
        text = np.repeat(np.arange(len(n)), n)
        out = np.empty((len(n), self.k), np.uint64)
        for k in range(self.k):
            draw = (s * self.mult[k]) >> np.uint64(64 - TABLE_BITS)
            a = self.tables[k][(draw + base).view(np.int64)]
            if len(high):
                a[high] = self.score(k, draw[high].view(np.int64), lnw[high])[0]
            least = np.flatnonzero(a == np.minimum.reduceat(a, first)[text])
            owner = text[least]
            won = least[np.append(True, owner[1:] != owner[:-1])]
            t = self.score(k, draw[won].view(np.int64), lnw[won])[1]
            out[:, k] = splitmix(s[won] + t.astype(np.int64).astype(np.uint64) * _MIX)
        return out


def similarity(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Generalised Jaccard of two (sorted shingles, weights)."""
    common, i, j = np.intersect1d(a[0], b[0], assume_unique=True, return_indices=True)
    low = np.minimum(a[1][i], b[1][j]).sum()
    total = a[1].sum() + b[1].sum() - low
    return float(low / total) if total > 0 else 0.0


def _cell_counts(size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, docs = np.zeros(1 << CELL_BITS, np.int64), 0
        for batch in batches:
            for _, _, raw, at in bytes_of(batch.column(0)):
                h, runs = shingles_of(*text_hashes(raw, at), size)
                docs += int(np.count_nonzero(runs))
                # a cell counts once a text
                both = np.sort(np.repeat(np.arange(len(runs)) << CELL_BITS, runs) | cells(h))
                both = both[np.append(True, both[1:] != both[:-1])] if len(both) else both
                counts += np.bincount(both & ((1 << CELL_BITS) - 1), minlength=len(counts))
        used = np.flatnonzero(counts)
        cell, n = np.append(used, -1), np.append(counts[used], docs)
        for i in range(0, len(cell), 50_000):
            yield pa.RecordBatch.from_arrays([pa.array(cell[i : i + 50_000]), pa.array(n[i : i + 50_000])], ["cell", "n"])

    return run


def text_digests(h: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits of each text's words in their order; texts without a word have zeros."""
    out, some = [], np.flatnonzero(n)
    first = (np.cumsum(n) - n)[some]
    place = np.arange(len(h)) - np.repeat(first, n[some])
    for mix in (h, splitmix(h + _MIX)):
        d = np.zeros(len(n), np.uint64)
        if len(some):
            d[some] = splitmix(np.add.reduceat(mix * splitmix(place.astype(np.uint64) + _MIX), first) + n[some].astype(np.uint64))
        out.append(d.view(np.int64))
    return out[0], out[1]


def _signatures(size: int, bands: int, rows: int, levels_at):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler, levels = Sampler(bands * rows), np.frombuffer(levels_at.value, np.uint8).astype(np.int64)
        for batch in batches:
            for lo, hi, raw, at in bytes_of(batch.column(1)):
                h, n = text_hashes(raw, at)
                t1, t2 = text_digests(h, n)
                s, tf, m = distinct(*shingles_of(h, n, size))
                some = np.flatnonzero(m)
                ids = batch.column(0).slice(lo, hi - lo).take(pa.array(some))
                if not len(some):
                    continue
                x = sampler.signatures(s, tf, levels[cells(s)], m[some]).reshape(len(some), bands, rows)
                b = np.broadcast_to(np.arange(bands, dtype=np.uint64), x.shape[:2])
                for j in range(rows):
                    b = splitmix(b * _STEP + x[:, :, j])
                keys = pa.ListArray.from_arrays(pa.array(np.arange(0, bands * len(some) + 1, bands, dtype=np.int32)), pa.array(np.ascontiguousarray(b).view(np.int64).ravel()))
                found = pa.RecordBatch.from_arrays([ids, pa.array(t1[some]), pa.array(t2[some]), keys], ["doc_id", "t1", "t2", "bands"])
                yield found.filter(ids.is_valid()) if ids.null_count else found

    return run


def _vectors(size: int):
    """Shingles of the texts that are compared, once each: the upper halves of their hashes, ascending, as often as they come."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, raw, at in bytes_of(batch.column(1)):
                h, runs = shingles_of(*text_hashes(raw, at), size)
                h, end = (h >> np.uint64(32)).astype(np.uint32), np.cumsum(runs)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array([np.sort(h[b - n : b]).tobytes() for b, n in zip(end, runs, strict=True)], pa.binary())], ["id", "v"])

    return run


def _verify(levels_at):
    """Similarities along stars: rows ``(a, id, role, v)`` come with the centre (role 0) before its members."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        levels, centre, last = np.frombuffer(levels_at.value, np.uint8).astype(np.int64), None, None

        def vector(x) -> tuple[np.ndarray, np.ndarray]:
            s, tf = np.unique(np.frombuffer(x.as_buffer(), np.uint32), return_counts=True)
            return s, weights(tf, levels[s >> np.uint32(32 - CELL_BITS)])

        for batch in batches:
            keep, sims = [], []
            a, role, v = batch.column(0).to_pylist(), batch.column(2).to_pylist(), batch.column(3)
            for i, (x, r) in enumerate(zip(a, role, strict=True)):
                if r == 0:
                    last, centre = x, vector(v[i])
                elif x == last:
                    keep.append(i)
                    sims.append(similarity(centre, vector(v[i])))
            rows = batch.take(pa.array(keep, pa.int64()))
            yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(1), pa.array(sims, pa.float64())], ["a", "b", "sim"])

    return run


def star_similarities(pairs: DataFrame, vectors: DataFrame, levels_at) -> DataFrame:
    """``(a, b, sim)`` of pairs. A centre's vector travels once for ``STAR_ROWS`` of its members, so no star is one task."""
    kind = vectors.schema["id"].dataType.simpleString()
    sizes = pairs.groupBy("a").agg(F.ceil(F.count("*") / STAR_ROWS).cast("int").alias("_n"))
    members = pairs.join(sizes, "a").select("a", F.pmod(F.xxhash64("b"), "_n").cast("int").alias("salt"), F.col("b").alias("id"), F.lit(1).alias("role"))
    centres = sizes.select("a", F.explode(F.sequence(F.lit(0), F.col("_n") - 1)).alias("salt"), F.col("a").alias("id"), F.lit(0).alias("role"))
    met = members.union(centres).join(vectors, "id").select("a", "id", "role", "v", "salt")
    dealt = met.repartition("a", "salt").sortWithinPartitions("a", "salt", "role").drop("salt")
    return dealt.mapInArrow(_verify(levels_at), f"a {kind}, b {kind}, sim double")


def _occurrences(h: np.ndarray) -> np.ndarray:
    """A number for each (shingle, how often it came before): common ones of two texts are the lesser counts."""
    new = np.append(True, h[1:] != h[:-1])[: len(h)]
    at = np.arange(len(h))
    return (h.astype(np.uint64) << np.uint64(32)) | (at - np.maximum.accumulate(np.where(new, at, 0))).astype(np.uint64)


def _block_links(levels_at, threshold: float):
    """A link for every two labels with a pair that meets the threshold, of all pairs of a left and a right member
    (``side`` 0, 1, or 2 for both)."""

    def run(t: pa.Table) -> pa.Table:
        levels = np.frombuffer(levels_at.value, np.uint8).astype(np.int64)
        label, side, v = t.column("label").to_pylist(), t.column("side").to_numpy(), [np.frombuffer(x, np.uint32) for x in t.column("v").to_pylist()]
        code = np.unique(np.array([str(x) for x in label]), return_inverse=True)[1]
        row = np.repeat(np.arange(len(v)), [len(x) for x in v])
        token, at, n = np.unique(np.concatenate([_occurrences(x) for x in v]), return_inverse=True, return_counts=True)
        w = weights(np.ones(len(token)), levels[(token >> np.uint64(64 - CELL_BITS)).astype(np.int64)])
        whole = np.bincount(row, w[at], len(v))
        # a text needs the threshold's share of its weight in shingles that some other text here has too
        able = np.bincount(row, np.where(n[at] > 1, w[at], 0), len(v)) >= (threshold - BLOCK_MARGIN) * whole
        left, right = np.flatnonzero(able & (side != 1)), np.flatnonzero(able & (side != 0))
        low = np.zeros((len(left), len(right)))
        if low.size:
            used = (n[at] > 1) & able[row]
            feature, column = np.unique(at[used], return_inverse=True)
            order = np.argsort(column, kind="stable")
            column, owner = column[order], row[used][order]
            for lo in range(0, len(feature), BLOCK_SHINGLES):
                a, b = np.searchsorted(column, [lo, lo + BLOCK_SHINGLES])
                held = np.zeros((len(v), min(BLOCK_SHINGLES, len(feature) - lo)), np.float32)
                held[owner[a:b], column[a:b] - lo] = 1
                low += (held[left] * w[feature[lo : lo + BLOCK_SHINGLES]].astype(np.float32)) @ held[right].T
        i, j = np.nonzero((low >= (threshold - BLOCK_MARGIN) * (whole[left][:, None] + whole[right][None, :] - low)) & (code[left][:, None] != code[right][None, :]))
        done, ends, bags = set(), [], {}
        for x, y in zip(left[i].tolist(), right[j].tolist(), strict=True):
            both = (min(code[x], code[y]), max(code[x], code[y]))
            if both not in done:
                for z in (x, y):
                    if z not in bags:
                        s, tf = np.unique(v[z], return_counts=True)
                        bags[z] = s, weights(tf, levels[s >> np.uint32(32 - CELL_BITS)])
                if similarity(bags[x], bags[y]) >= threshold:
                    done.add(both)
                    ends.append((x, y))
        ids = t.column("id").combine_chunks()
        return pa.table({"a": ids.take(pa.array([x for x, _ in ends], pa.int64())), "b": ids.take(pa.array([y for _, y in ends], pa.int64()))})

    return run


def block_links(buckets: DataFrame, vectors: DataFrame, levels_at, threshold: float) -> DataFrame:
    """Links between members of different labels in the same bucket, from all pairs of them: ``buckets(key, id, label)``.

    A bucket is dealt into blocks, many for a label with many members, shared ones for the labels with few, and every
    two blocks meet in a task unless both hold the same label only. Texts travel once a pair of blocks.
    """
    kind = buckets.schema["id"].dataType.simpleString()
    per = buckets.groupBy("key", "label").agg(F.count("*").alias("n")).withColumn("own", F.col("n") >= BLOCK_ROWS)
    few = per.where("NOT own").groupBy("key").agg(F.sum("n").alias("_few"))
    placed = buckets.join(per, ["key", "label"]).join(few, "key", "left")
    salt = F.pmod(F.xxhash64("id"), F.ceil(F.when(F.col("own"), F.col("n")).otherwise(F.col("_few")) / BLOCK_ROWS))
    placed = materialize(placed.select("key", "id", "label", "own", F.concat_ws(" ", salt.cast("string"), F.when(F.col("own"), F.col("label").cast("string"))).alias("block")), "blocks")
    x = placed.groupBy("key", "block").agg(F.first("own").alias("own"), F.first("label").alias("label"))
    y = x.select("key", F.col("block").alias("_b"), F.col("own").alias("_own"), F.col("label").alias("_l"))
    met = x.join(y, "key").where("block <= _b AND NOT (own AND _own AND label = _l)")
    sides = F.when(F.col("block") == F.col("_b"), F.expr("array(struct(block AS block, 2 AS side))")).otherwise(F.expr("array(struct(block AS block, 0 AS side), struct(_b AS block, 1 AS side))"))
    met = met.select("key", F.xxhash64("key", "block").alias("x"), F.xxhash64("key", "_b").alias("y"), F.explode(sides).alias("s")).select("key", "x", "y", "s.*")
    dealt = placed.select("key", "block", "id", "label").join(met, ["key", "block"]).join(vectors, "id").select("key", "x", "y", "side", "id", "label", "v")
    return dealt.groupBy("key", "x", "y").applyInArrow(_block_links(levels_at, threshold), f"a {kind}, b {kind}")


def pair_links(verify, threshold: float):
    """The same as ``block_links``, pair by pair through ``verify``."""

    def run(buckets: DataFrame) -> DataFrame:
        other = buckets.select("key", F.col("id").alias("b"), F.col("label").alias("_l"))
        pairs = buckets.withColumnRenamed("id", "a").join(other, "key").where("a < b AND label <> _l").select("a", "b").distinct()
        return verify(pairs).where(F.col("sim") >= threshold).select("a", "b")

    return run


def labels_of(links: DataFrame, score: DataFrame) -> DataFrame:
    """``(node, label)``: equal labels mean one component, though not the reverse.

    Every text points to the highest ranked one that it or a neighbour is; pointers are followed for four steps.
    """
    rank = F.struct("score", F.xxhash64("id").alias("h"), "id")
    ends = links.select("a", "b").union(links.select("b", "a")).join(score.select(F.col("id").alias("b"), rank.alias("r")), "b")
    up = ends.select(F.col("a").alias("id"), "r").union(score.join(ends.select(F.col("a").alias("id")).distinct(), "id", "left_semi").select("id", rank)).groupBy("id").agg(F.max("r").alias("r")).select(F.col("id").alias("node"), F.col("r.id").alias("label"))
    for name in ("pointers", "labels"):
        up = materialize(up, name)
        on = up.select(F.col("node").alias("_n"), F.col("label").alias("_l"))
        up = up.join(on, F.col("label") == F.col("_n")).select("node", F.col("_l").alias("label"))
    return up


def resolve_buckets(members: DataFrame, bands_of: DataFrame, verify, threshold: float, rest=None) -> DataFrame | None:
    """Links ``(a, b)`` that make the components of all buckets: as if all pairs of every bucket were compared.

    ``members(band, key, id)``; ``bands_of(id, bands)``. A bucket of at most ``SMALL`` members is compared pair by
    pair. In a larger one every member is compared with two centres: the member with the largest crowd in all its
    buckets (a text whose near copies the others are), and the one of a share of the ids, another share for every
    band, so that a text meets many centres over its bands. A bucket whose members then are one component is done.
    The others are split by further bands (``STEPS``; the first step tries three bands, each on its own), the finer
    buckets get centres of their own, and pairs that are compared already or are known to be in one component are
    left out. Stars may leave texts apart that are linked, so the end is exact: in every bucket that still holds several
    components, all pairs of members of different ones are compared (``rest``: links of ``(key, id, label)``; pair by
    pair without it). That is quadratic only in the members that no star linked, times their bucket.
    """
    crowd = members.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    m = materialize(members.join(crowd, "key"), "members")
    score = materialize(m.groupBy("id").agg(F.sum("n").alias("score")), "scores")
    whole = m.where(f"n > {SMALL}").select("key", "id")
    m = m.drop("n").join(score, "id").withColumn("label", F.col("id"))
    sims = links = None
    for step in range(len(STEPS) + 1):
        m = materialize(m, "buckets") if step else m
        h = F.xxhash64("id")
        rank = F.struct("score", h.alias("h"), "id", "label")
        own = F.when(F.pmod(h, F.lit(CENTRES)) == F.col("band") % CENTRES, rank)
        stats = m.groupBy("key").agg(F.count("*").alias("n"), F.min("label").alias("lo"), F.max("label").alias("hi"), F.max(rank).alias("c0"), F.max(own).alias("c1")).where("n > 1 AND lo <> hi")
        m = materialize(m.join(stats.select("key", "n", F.array_distinct(F.array_compact(F.array("c0", "c1"))).alias("centres")), "key"), "members")
        star = m.where(f"n > {SMALL}").select("id", "label", F.explode("centres").alias("c")).where("c.id <> id AND c.label <> label").select(F.col("c.id").alias("a"), F.col("id").alias("b"))
        few = m.where(f"n <= {SMALL}").groupBy("key").agg(F.collect_list(F.struct("id", "label")).alias("xs"))
        each = few.select(F.explode("xs").alias("x"), "xs").select("x", F.explode("xs").alias("y")).where("x.id < y.id AND x.label <> y.label")
        pairs = star.select(F.least("a", "b").alias("x"), F.greatest("a", "b").alias("y"), "a").union(each.select(F.col("x.id").alias("x"), F.col("y.id").alias("y"), F.col("x.id").alias("a")))
        pairs = pairs.groupBy("x", "y").agg(F.min("a").alias("a"))
        if sims is not None:
            pairs = pairs.join(sims.select(F.least("a", "b").alias("x"), F.greatest("a", "b").alias("y")), ["x", "y"], "left_anti")
        pairs = pairs.select("a", F.when(F.col("a") == F.col("x"), F.col("y")).otherwise(F.col("x")).alias("b"))
        now = materialize(verify(materialize(pairs, "pairs")), "similar")
        new = now.where(F.col("sim") >= threshold).select("a", "b")
        sims, links = (now, new) if sims is None else (sims.union(now), links.union(new))
        crowded = m.where(f"n > {SMALL}").select("key", "band", "id", "score")
        if step == len(STEPS) or crowded.isEmpty():
            break
        known = materialize(labels_of(links, score), "labels")
        crowded = crowded.join(known, F.col("id") == F.col("node"), "left").withColumn("label", F.coalesce("label", "id")).drop("node")
        mixed = crowded.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo <> hi").select("key")
        wide = crowded.join(mixed, "key").join(bands_of, "id")
        further = [F.get("bands", (F.col("band") + F.lit(k)) % F.size("bands")) for k in STEPS[step]]
        finer = F.array(*[F.xxhash64("key", F.lit(k), x) for k, x in zip(STEPS[step], further, strict=True)]) if step == 0 else F.array(F.xxhash64("key", *further))
        m = wide.select(F.explode(finer).alias("key"), "band", "id", "score", "label")
    if not whole.isEmpty():
        known = materialize(connected_components(links), "components")
        named = whole.join(known, F.col("id") == F.col("node"), "left").select("key", "id", F.coalesce("component", "id").alias("label"))
        mixed = named.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo <> hi").select("key")
        left = materialize(named.join(mixed, "key"), "unresolved")
        if not left.isEmpty():
            links = links.union(materialize((rest or pair_links(verify, threshold))(left), "rest"))
    return None if links.isEmpty() else links


def near_duplicates(docs: DataFrame, threshold: float = 0.8, shingle: int = 5, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """Documents with ``class_id`` (smallest doc_id of the near-duplicate group) and ``kept`` (doc_id = class_id).

    A text of fewer words than a shingle is one shingle. Null texts, texts without a word and rows without doc_id
    belong to no group: class_id is their doc_id and they are kept. Rows with equal words are one class whatever
    their number; rows that share a doc_id are one document. Input columns named like a result are replaced.
    """
    spark = docs.sparkSession
    docs = keep_columns(docs, RESULT)
    counted = docs.select("text").where("text IS NOT NULL").mapInArrow(_cell_counts(shingle), "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n"))
    cell = counted.toArrow()  # at most 2^18 + 1 rows
    counts = np.zeros(1 << CELL_BITS, np.int64)
    at, n = cell.column("cell").to_numpy(), cell.column("n").to_numpy()
    counts[at[at >= 0]] = n[at >= 0]
    levels_at = spark.sparkContext.broadcast(level_of(idf_by_cell(counts, int(n[at < 0].sum()))).astype(np.uint8).tobytes())

    kind = docs.schema["doc_id"].dataType.simpleString()
    sigs = materialize(docs.select("doc_id", "text").mapInArrow(_signatures(shingle, bands, rows, levels_at), f"doc_id {kind}, t1 long, t2 long, bands array<long>"), "signatures")
    classes = materialize(sigs.groupBy("t1", "t2").agg(F.min("doc_id").alias("id"), F.first("bands").alias("bands")), "text-classes")
    bands_of = classes.select("id", "bands")  # texts that share a doc_id share a row
    bands_of = bands_of.groupBy("id").agg(F.min("bands").alias("bands"))
    members = classes.select("id", F.posexplode("bands").alias("band", "key")).distinct()
    crowded = members.groupBy("key").agg(F.count("*").alias("n")).where("n > 1").select("key")
    compared = members.join(crowded, "key", "left_semi").select("id").distinct()
    texts = docs.select(F.col("doc_id").alias("id"), "text").join(compared, "id", "left_semi").dropDuplicates(["id"])
    vectors = materialize(texts.mapInArrow(_vectors(shingle), f"id {kind}, v binary"), "shingle-vectors")

    links = resolve_buckets(members, bands_of, lambda pairs: star_similarities(pairs, vectors, levels_at), threshold, lambda left: block_links(left, vectors, levels_at, threshold))
    if links is None:
        found = classes.select("t1", "t2", F.col("id").alias("class_id"))
    else:
        parts = materialize(connected_components(links), "components")
        found = classes.join(parts, F.col("id") == F.col("node"), "left").select("t1", "t2", F.coalesce("component", "id").alias("class_id"))
    by_doc = sigs.select("doc_id", "t1", "t2").join(found, ["t1", "t2"]).groupBy("doc_id").agg(F.min("class_id").alias("class_id")).withColumnRenamed("doc_id", "_id")
    d = docs.join(by_doc, F.col("doc_id") == F.col("_id"), "left").drop("_id").withColumn("class_id", F.coalesce("class_id", "doc_id"))
    return d.withColumn("kept", F.coalesce(F.col("class_id") == F.col("doc_id"), F.lit(True)))
