"""Greedy grouping of an ordered list of similar sequences, exact and parallel.

A group ends where its leader's look-ahead first fails the criterion, at most ``size`` rows on. So every row has a
jump ``next`` that depends on the following rows only, and the groups are the orbit of rank 0 under the jump. Rows
are cut into blocks (with a halo of the rows after them); a block's effect is a map from entry offset to exit
offset, both below ``size``; maps compose associatively, so true entries follow from a tree of compositions, and
every block is then replayed from its entry.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from typing import Protocol

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from groupdeal.operators.search import tasks
from groupdeal.plans.durable import materialize


@dataclass(frozen=True)
class Criterion:
    """When a sequence leaves its leader's group: ``fails`` is SQL over two sequences."""

    kind: str
    value: int

    @staticmethod
    def absolute(d: int = 2) -> Criterion:
        """Distance above max(d, half the length of the later sequence)."""
        return Criterion("absolute", d)

    @staticmethod
    def normalized(percent: int = 86) -> Criterion:
        """Distance above ``percent`` hundredths of the longer length, in whole numbers."""
        return Criterion("normalized", percent)

    def bound(self, a: str, b: str) -> str:
        """Largest distance that stays in the group."""
        if self.kind == "absolute":
            return f"greatest({self.value}, length({b}) div 2)"
        return f"({self.value} * greatest(length({a}), length({b}))) div 100"

    def fails(self, a: str, b: str) -> str:
        return f"levenshtein({a}, {b}, int({self.bound(a, b)})) = -1"


class Grouper(Protocol):
    """Anything that adds group_id and pos to ranked entries."""

    def __call__(self, ranked: DataFrame) -> DataFrame: ...


def with_halo(ranked: DataFrame, block: int, size: int) -> DataFrame:
    """Block of every row; the first ``size - 1`` rows of a block also go to the block before, as halo."""
    own = F.expr(f"rank div {block}")
    both = F.when((F.col("rank") % block < size - 1) & (F.col("rank") >= block), F.array(own, own - 1)).otherwise(F.array(own))
    return ranked.withColumn("block", F.explode(both))


def next_jump(ranked: DataFrame, criterion: Criterion, size: int = 20, block: int = 50_000) -> DataFrame:
    """Add ``block`` and ``jump``: rows from a leader to the next leader, were this row a leader.

    The rows ahead are tried one by one and the first that fails ends the search, so a row costs as many distances
    as its group would have members.
    """
    order = Window.partitionBy("block").orderBy("rank")
    d = with_halo(ranked, block, size).withColumns({f"_a{k}": F.lead("seq", k).over(order) for k in range(1, size)})
    tries = " ".join(f"WHEN _a{k} IS NULL OR {criterion.fails('seq', f'_a{k}')} THEN {k}" for k in range(1, size))
    jump = F.expr(f"CAST(CASE {tries} ELSE {size} END AS int)") if size > 1 else F.lit(1)
    return d.where(F.expr(f"rank div {block} = block")).withColumn("jump", jump).drop(*[f"_a{k}" for k in range(1, size)])


def block_exit_map(jumps: DataFrame, size: int, block: int) -> DataFrame:
    """``(block, exits)``: for every entry offset the offset at which the walk enters the next block."""

    def exits(t: pa.Table) -> pa.Table:
        t = t.sort_by("rank")
        at, n, jump = t.column("block")[0].as_py(), t.num_rows, t.column("jump").to_numpy()
        out = np.arange(n + size)  # positions past the end stay where they are
        for i in range(n - 1, -1, -1):
            out[i] = out[i + jump[i]]
        entry = [max(int(out[o]) - block, 0) for o in range(size)]  # the last block's exits lead nowhere
        return pa.table({"block": pa.array([at], pa.int64()), "exits": pa.array([entry], pa.list_(pa.int32()))})

    return jumps.select("block", "rank", "jump").groupBy("block").applyInArrow(exits, "block long, exits array<int>")


def block_entries(maps: DataFrame, fan: int = 1000) -> DataFrame:
    """``(block, entry)`` by composing exit maps in a tree of the given fan; the last level is one row."""
    level = maps.select(F.col("block").alias("id"), "exits")
    levels = [level]
    while True:
        grouped = level.withColumn("up", F.expr(f"id div {fan}")).groupBy("up").agg(F.array_sort(F.collect_list(F.struct("id", "exits"))).alias("xs"))
        if level.count() == 1:
            break
        start = F.expr("transform(sequence(0, size(xs[0].exits) - 1), o -> o)")
        level = materialize(grouped.select(F.col("up").alias("id"), F.aggregate("xs", start, lambda a, x: F.transform(a, lambda o: F.get(x["exits"], o))).alias("exits")), "exit-maps")
        levels.append(level)
    entries = level.select("id", F.lit(0).alias("entry"))
    for lower in reversed(levels[:-1]):
        xs = lower.withColumn("up", F.expr(f"id div {fan}")).groupBy("up").agg(F.array_sort(F.collect_list(F.struct("id", "exits"))).alias("xs"))
        walked = xs.join(entries.withColumnRenamed("id", "up"), "up").select(F.expr("aggregate(xs, named_struct('at', entry, 'out', cast(array() AS array<struct<id: bigint, entry: int>>)), (s, x) -> named_struct('at', x.exits[s.at], 'out', concat(s.out, array(named_struct('id', x.id, 'entry', s.at)))), s -> s.out)").alias("o"))
        entries = walked.select(F.explode("o").alias("x")).select("x.id", "x.entry")
    return entries.withColumnRenamed("id", "block")


def replay_groups(jumps: DataFrame, entries: DataFrame) -> DataFrame:
    """Every row with ``_k``, the leaders of its block up to it, and ``_s``, the rank of the last of them (null: none yet)."""
    joined = jumps.join(entries, "block")
    kept = [f for f in joined.schema if f.name not in ("entry", "jump")]

    def replay(t: pa.Table) -> pa.Table:
        t = t.sort_by("rank")
        flags, jump, i = np.zeros(t.num_rows, np.int64), t.column("jump").to_numpy(), t.column("entry")[0].as_py()
        while i < len(flags):
            flags[i] = 1
            i += int(jump[i])
        k, rank = np.cumsum(flags), t.column("rank").to_numpy()
        last = pa.array(rank[np.maximum(np.flatnonzero(flags)[k - 1], 0)] if k[-1] else rank, mask=k == 0)
        return t.select([f.name for f in kept]).append_column("_k", pa.array(k)).append_column("_s", last)

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept) + ", _k long, _s long"
    return joined.select(*[f.name for f in kept], "entry", "jump").groupBy("block").applyInArrow(replay, schema)


def count_leaders(flagged: DataFrame) -> DataFrame:
    """``_k`` and ``_s`` of ``replay_groups`` from ``starts`` flags of ranked rows with a ``block``."""
    inside = Window.partitionBy("block").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    return flagged.withColumns({"_k": F.sum(F.col("starts").cast("long")).over(inside), "_s": F.max(F.when(F.col("starts"), F.col("rank"))).over(inside)}).drop("starts")


def number_groups(counted: DataFrame) -> DataFrame:
    """``group_id`` (dense, from 0) and ``pos`` from the leaders counted in each block."""
    per = counted.groupBy("block").agg(F.max("_k").alias("_n"), F.max("_s").alias("_last"))
    order = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)  # a row per block
    before = per.select("block", F.coalesce(F.sum("_n").over(order), F.lit(0)).alias("_before"), F.max("_last").over(order).alias("_open"))
    d = counted.join(before, "block").withColumn("group_id", F.col("_before") + F.col("_k") - 1).withColumn("pos", (F.col("rank") - F.coalesce("_s", "_open")).cast("int"))
    return d.drop("block", "_k", "_s", "_before", "_open")


def group_segments(ranked: DataFrame, criterion: Criterion, size: int = 20, block: int = 50_000) -> DataFrame:
    """Ranked sequences with ``group_id`` and ``pos``: equal to the serial scan, whatever the block size (>= size)."""
    jumps = materialize(next_jump(ranked, criterion, size, block), "jumps")
    maps = materialize(block_exit_map(jumps, size, block), "exit-maps")
    return number_groups(materialize(replay_groups(jumps, block_entries(maps)), "replayed"))


def _edit_distances(a: list[bytes], b: list[bytes]) -> np.ndarray:
    """Levenshtein distances of pairs of up to 63 bytes, all pairs at once: a column of the table is two words of bits."""
    n, m = np.array([len(x) for x in a]), np.array([len(x) for x in b])
    wa, wb = max(1, n.max()), max(1, m.max())
    fixed = lambda xs, w: np.frombuffer(b"".join(x.ljust(w, b"\0") for x in xs), np.uint8).reshape(-1, w)
    ta, tb = fixed(a, wa), fixed(b, wb)
    one, distance = np.uint64(1), n.copy()
    top = one << np.maximum(n - 1, 0).astype(np.uint64)
    up, down = (one << n.astype(np.uint64)) - one, np.zeros(len(n), np.uint64)
    for j in range(wb):
        eq = np.zeros(len(n), np.uint64)
        for i in range(wa):
            eq |= ((ta[:, i] == tb[:, j]) & (i < n)).astype(np.uint64) << np.uint64(i)
        xv = eq | down
        xh = (((eq & up) + up) ^ up) | eq
        plus, minus = down | ~(xh | up), up & xh
        go = j < m
        distance += go * (((plus & top) != 0).astype(np.int64) - ((minus & top) != 0))
        plus, minus = plus << one | one, minus << one
        up, down = np.where(go, minus | ~(xv | plus), up), np.where(go, plus & xv, down)
    return np.where(n == 0, m, distance)


def _jumps(seqs: pa.Array, criterion: Criterion, size: int) -> np.ndarray:
    """Rows from each row to the next leader, were it a leader; the end of ``seqs`` ends a group.

    A pair with a common start is at most as far apart as what follows it in the longer one, and neighbours that share a
    start pass it on: in a sorted list few pairs are left to compare.
    """
    text = [x.encode() for x in seqs.to_pylist()]
    length, n = np.array([len(x) for x in text]), len(text)
    width = max(1, length.max())
    chars = np.frombuffer(b"".join(x.ljust(width, b"\0") for x in text), np.uint8).reshape(n, width)
    differs = np.concatenate([chars[1:] != chars[:-1], np.ones((n - 1, 1), bool)], axis=1)
    shared = np.minimum(np.argmax(differs, axis=1), np.minimum(length[1:], length[:-1]))
    jump, start = np.full(n, size), np.full(n, width + 1)
    live = np.arange(n)
    for k in range(1, size):
        ends = live + k >= n
        jump[live[ends]] = k
        live = live[~ends]
        start[live] = np.minimum(start[live], shared[live + k - 1])
        longer = np.maximum(length[live], length[live + k])
        bound = np.maximum(criterion.value, length[live + k] // 2) if criterion.kind == "absolute" else criterion.value * longer // 100
        near = longer - start[live] <= bound
        open_ = np.flatnonzero(~near)
        if len(open_):  # equal letters at equal places are a bound too
            i, j = live[open_], live[open_] + k
            at = np.arange(width)
            same = ((chars[i] == chars[j]) & (at < np.minimum(length[i], length[j])[:, None])).sum(1)
            near[open_] = longer[open_] - same <= bound[open_]
            open_ = open_[~near[open_]]
        for lo in range(0, len(open_), 4_096):
            part = open_[lo : lo + 4_096]
            if width <= 63:
                far = _edit_distances([text[i] for i in live[part]], [text[i + k] for i in live[part]])
            else:
                far = np.array([_edit_distance(text[i], text[i + k]) for i in live[part]])
            near[part] = far <= bound[part]
        jump[live[~near]] = k
        live = live[near]
    return jump


def _edit_distance(a: bytes, b: bytes) -> int:
    """Levenshtein distance of long strings, a row at a time."""
    row = np.arange(len(b) + 1)
    other = np.frombuffer(b, np.uint8)
    for i, x in enumerate(a, 1):
        cost = np.minimum(row[1:] + 1, row[:-1] + (other != x))
        cost = np.append(i, cost) - np.arange(len(b) + 1)
        row = np.minimum.accumulate(cost) + np.arange(len(b) + 1)
    return int(row[-1])


def block_walks(ranked: DataFrame, criterion: Criterion, size: int = 20, block: int = 50_000) -> DataFrame:
    """``(block, jumps, exits)``, a row a block: a byte for each row's jump, and the exit map of ``block_exit_map``."""

    def walk(t: pa.Table) -> pa.Table:
        t = t.sort_by("rank")
        at = t.column("block")[0].as_py()
        own = int(np.searchsorted(t.column("rank").to_numpy(), (at + 1) * block))
        jump = _jumps(t.column("seq").combine_chunks(), criterion, size)[:own]
        out = list(range(own + size))  # positions past the end stay where they are
        for i, k in zip(range(own - 1, -1, -1), reversed(jump.tolist()), strict=True):
            out[i] = out[i + k]
        exits = [max(out[o] - block, 0) for o in range(size)]
        return pa.table({"block": pa.array([at], pa.int64()), "jumps": pa.array([jump.astype(np.uint8).tobytes()], pa.binary()), "exits": pa.array([exits], pa.list_(pa.int32()))})

    d = with_halo(ranked.select("rank", "seq"), block, size)
    # an explicit count keeps adaptive execution from merging the blocks, which are small beside their work
    return d.repartition(tasks(ranked.sparkSession), "block").groupBy("block").applyInArrow(walk, "block long, jumps binary, exits array<int>")


def group_sizes(ranked: DataFrame, criterion: Criterion, size: int = 20, block: int = 50_000) -> DataFrame:
    """``(n, n_groups)``: how many groups have ``n`` rows, without a row an entry. Groups are those of ``group_segments``.

    ``size`` is below 256, so that a jump is a byte.
    """
    walks = materialize(block_walks(ranked, criterion, size, block), "walks")
    entries = block_entries(materialize(walks.select("block", "exits"), "exit-maps"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for jumps, i in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                sizes = np.zeros(size + 1, np.int64)
                while i < len(jumps):
                    sizes[jumps[i]] += 1
                    i += jumps[i]
                n = np.flatnonzero(sizes)
                yield pa.RecordBatch.from_arrays([pa.array(n), pa.array(sizes[n])], ["n", "n_groups"])

    found = walks.join(entries, "block").select("jumps", "entry").mapInArrow(count, "n long, n_groups long")
    return found.groupBy("n").agg(F.sum("n_groups").alias("n_groups"))


def group_window_scan(ranked: DataFrame, criterion: Criterion, size: int = 20, block: int = 50_000) -> DataFrame:
    """Variant: a leader collects every fitting, still ungrouped row among the next ``size - 1``, not only a run.

    What a block hands to the next one is which of its first ``size - 1`` rows are taken. Blocks are scanned at once
    with nothing taken, then those whose predecessor handed over something else again, until nothing changes: the
    first block is right from the start, so a fixed point equals the serial scan. Scans forget their start after a
    few groups, so the second round is the last but for chance.
    """
    order = Window.partitionBy("block").orderBy("rank")
    d = with_halo(ranked, block, size).withColumns({f"_a{k}": F.lead("seq", k).over(order) for k in range(1, size)})
    fit = " + ".join(f"CASE WHEN _a{k} IS NOT NULL AND NOT ({criterion.fails('seq', f'_a{k}')}) THEN {1 << (k - 1)}L ELSE 0L END" for k in range(1, size))
    d = d.where(F.expr(f"rank div {block} = block")).withColumn("fit", F.expr(fit)).drop(*[f"_a{k}" for k in range(1, size)])
    d = materialize(d, "fits")

    def scan(t: pa.Table) -> tuple[list[tuple[int, int, int]], int]:
        """``(rank, leader, place)`` of all rows that leaders of this block take, and what is taken of the next block."""
        t = t.sort_by("rank")
        taken, out = t.column("taken")[0].as_py(), []
        for r, fit in zip(t.column("rank").to_pylist(), t.column("fit").to_pylist(), strict=True):
            if not taken & 1:
                new = fit << 1 & ~taken
                out += [(r, r, 0), *((r + k, r, n) for n, k in enumerate([k for k in range(1, size) if new >> k & 1], 1))]
                taken |= new
            taken >>= 1
        return out, taken

    def hand_over(t: pa.Table) -> pa.Table:
        return pa.table({"block": t.column("block").slice(0, 1), "taken": t.column("taken").slice(0, 1), "handed": pa.array([scan(t)[1]], pa.int64())})

    state, todo = None, d.select("block").distinct().withColumn("taken", F.lit(0).cast("bigint"))
    while True:
        now = materialize(d.select("block", "rank", "fit").join(todo, "block").groupBy("block").applyInArrow(hand_over, "block long, taken long, handed long"), "handed")
        state = now if state is None else materialize(state.join(now.select("block"), "block", "left_anti").unionByName(now), "handed")
        given = state.select((F.col("block") + 1).alias("block"), F.col("handed").alias("new"))
        todo = materialize(state.join(given, "block").where("taken <> new").select("block", F.col("new").alias("taken")), "changed")
        if todo.isEmpty():
            break

    def claims(t: pa.Table) -> pa.Table:
        rows = np.array(scan(t)[0], np.int64).reshape(-1, 3)
        return pa.table({"rank": rows[:, 0], "leader_rank": rows[:, 1], "pos": rows[:, 2].astype(np.int32)})

    own = d.select("block", "rank", "fit").join(state.select("block", "taken"), "block").groupBy("block").applyInArrow(claims, "rank long, leader_rank long, pos int")
    return d.drop("fit", "block").join(own, "rank")


def group_by_mass(ranked: DataFrame, mass: Column, tolerance: int | None = None, size: int = 20) -> DataFrame:
    """Groups for mass filters: ``ranked`` is in mass order; runs of ``size``, or runs whose gaps stay within ``tolerance``."""
    if tolerance is None:
        return ranked.withColumns({"group_id": F.expr(f"rank div {size}"), "pos": (F.col("rank") % size).cast("int")})
    prev = ranked.select((F.col("rank") + 1).alias("rank"), mass.alias("_prev"))
    gap = ranked.join(prev, "rank", "left").withColumn("starts", F.coalesce(mass - F.col("_prev") > tolerance, F.lit(True))).drop("_prev")
    return number_groups(count_leaders(gap.withColumn("block", F.expr("rank div 50000"))))


def group_by_key(df: DataFrame, key: list[str], order: list[str]) -> DataFrame:
    """Groups given from outside (any clustering): ``pos`` counts inside a key."""
    return df.withColumn("pos", (F.row_number().over(Window.partitionBy(*key).orderBy(*order)) - 1).cast("int"))


def group_by_kmers(df: DataFrame, k: int = 3, hashes: int = 2) -> DataFrame:
    """Sequence clusters by MinHash: sequences whose ``hashes`` least hashed k-mers agree share ``group_key`` (a shorter
    sequence is its own k-mer). A cluster goes to ``group_by_key`` as a group of any size."""
    mers = f"transform(sequence(1, greatest(1, length(seq) - {k - 1})), i -> substring(seq, i, {k}))"
    least = ", ".join(f"array_min(transform({mers}, x -> md5(concat('{h}|', x))))" for h in range(hashes))
    return df.withColumn("group_key", F.expr(f"md5(concat({least}))"))


def group_by_peak_signature(ions: DataFrame, hashes: int = 3) -> DataFrame:
    """Spectrum-level groups: entries whose ``hashes`` least hashed peak bins agree."""
    mins = [F.min(F.md5(F.concat(F.lit(f"{k}|"), F.col("bin").cast("string")))).alias(f"h{k}") for k in range(hashes)]
    return ions.groupBy("entry_rank").agg(*mins).select("entry_rank", F.md5(F.concat(*[f"h{k}" for k in range(hashes)])).alias("group_key"))


def groups_of(grouped: DataFrame) -> DataFrame:
    """``(group_id, start_rank, size, leader)``."""
    return grouped.groupBy("group_id").agg(F.min("rank").alias("start_rank"), F.count("*").cast("int").alias("size"), F.min_by("seq", "rank").alias("leader"))


def group_stats(grouped: DataFrame, size: int = 20) -> DataFrame:
    """Number of groups, mean size, share of full groups."""
    g = grouped.groupBy("group_id").agg(F.count("*").alias("n"))
    return g.agg(F.count("*").alias("n_groups"), F.sum("n").alias("n_entries"), F.avg("n").alias("mean_size"), F.avg((F.col("n") == size).cast("double")).alias("full_share"))


def stats_of_sizes(sizes: DataFrame, size: int = 20) -> DataFrame:
    """``group_stats`` from ``group_sizes``."""
    groups, rows = F.sum("n_groups"), F.sum(F.col("n") * F.col("n_groups"))
    return sizes.agg(F.coalesce(groups, F.lit(0)).alias("n_groups"), rows.alias("n_entries"), (rows / groups).alias("mean_size"), (F.sum(F.when(F.col("n") == size, F.col("n_groups")).otherwise(0)) / groups).alias("full_share"))


def group_histogram(grouped: DataFrame) -> DataFrame:
    """Groups by their size."""
    return grouped.groupBy("group_id").agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("n_groups"))
