"""Mixing sources to target weights by pivotal dependent rounding.

A source's rate (target words over its words) gives every document a whole number of copies plus one fractional
copy probability. Pairs of fractional documents pass word mass between each other, in a random direction that
keeps expectations, until one probability is 0 or 1; the source's word total never moves. Blocks of documents are
folded independently, the one fractional document that each leaves goes to the next level of a reduction tree,
and the last one of a source is settled at the root. Randomness is a hash of seed, level and ids: reruns agree.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from groupdeal.llm.common import WORD, materialize

WEIGHTS = (5.0, 2.0, 1.0)
MOST_COPIES = 3.0
#: Documents that a fold takes on average.
BLOCK = 128


def source_targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, most: float = MOST_COPIES) -> DataFrame:
    """``(source, source_size, n_docs, target)`` of ``sizes(source, size, n)``: shares by repeating weights in code point order (null last), capped.

    Water filling: the level L with sum(min(cap, L * weight)) = all words is found from running sums over sources
    ordered by cap per weight, which equals resharing the excess until no source is above its cap.
    """
    s = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.sum("n").alias("n_docs"))
    s = s.withColumn("_i", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1)
    s = s.withColumn("_w", F.element_at(F.array(*map(F.lit, weights)), (F.col("_i") % len(weights) + 1).cast("int"))).withColumn("_cap", most * F.col("source_size"))
    every, order = Window.partitionBy(), Window.orderBy(F.col("_cap") / F.col("_w"), "_i")
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    s = s.withColumn("_all", F.sum("source_size").over(every).cast("double"))
    s = s.withColumn("_level", (F.col("_all") - F.coalesce(F.sum("_cap").over(before), F.lit(0.0))) / (F.sum("_w").over(every) - F.coalesce(F.sum("_w").over(before), F.lit(0.0))))
    s = s.withColumn("_level", F.max(F.when(F.col("_level") * F.col("_w") <= F.col("_cap"), F.col("_level"))).over(every))
    return s.select("source", "source_size", "n_docs", F.least("_cap", F.coalesce(F.col("_level") * F.col("_w"), F.col("_cap"))).alias("target"))


def _uniform(*parts: str) -> str:
    return f"(cast(xxhash64({', '.join(parts)}) & 9007199254740991 AS double) / 9007199254740992D)"


def _fold(items: str, seed: int, level: int) -> Column:
    """Fold an array of (o, id, w, n, p): (active, out), out holding (id, w, n, up) of settled documents."""
    item, out = "struct<o: bigint, id: ID, w: bigint, n: bigint, p: double>", "array<struct<id: ID, w: bigint, n: bigint, up: int>>"
    # mass that can move from b to a (first settles: a at 1 or b at 0), and from a to b
    to_a, to_b = "least((1 - s.a.p) * s.a.w * s.a.n, b.p * b.w * b.n)", "least(s.a.p * s.a.w * s.a.n, (1 - b.p) * b.w * b.n)"
    step = f"""
      CASE WHEN s.a IS NULL THEN named_struct('a', b, 'out', s.out) ELSE
        transform(array(named_struct('da', {to_a}, 'db', {to_b}, 'ma', s.a.w * s.a.n, 'mb', b.w * b.n)), z ->
          CASE WHEN {_uniform(str(seed), str(level), "s.a.id", "b.id")} * (z.da + z.db) < z.db THEN
            CASE WHEN (1 - s.a.p) * z.ma <= b.p * z.mb
              THEN named_struct('a', named_struct('o', b.o, 'id', b.id, 'w', b.w, 'n', b.n, 'p', b.p - z.da / z.mb), 'out', concat(s.out, array(named_struct('id', s.a.id, 'w', s.a.w, 'n', s.a.n, 'up', 1))))
              ELSE named_struct('a', named_struct('o', s.a.o, 'id', s.a.id, 'w', s.a.w, 'n', s.a.n, 'p', s.a.p + z.da / z.ma), 'out', concat(s.out, array(named_struct('id', b.id, 'w', b.w, 'n', b.n, 'up', 0)))) END
          ELSE
            CASE WHEN s.a.p * z.ma <= (1 - b.p) * z.mb
              THEN named_struct('a', named_struct('o', b.o, 'id', b.id, 'w', b.w, 'n', b.n, 'p', b.p + z.db / z.mb), 'out', concat(s.out, array(named_struct('id', s.a.id, 'w', s.a.w, 'n', s.a.n, 'up', 0))))
              ELSE named_struct('a', named_struct('o', s.a.o, 'id', s.a.id, 'w', s.a.w, 'n', s.a.n, 'p', s.a.p - z.db / z.ma), 'out', concat(s.out, array(named_struct('id', b.id, 'w', b.w, 'n', b.n, 'up', 1)))) END
          END)[0] END"""
    return F.expr(f"aggregate(array_sort({items}), named_struct('a', cast(null AS {item}), 'out', cast(array() AS {out})), (s, b) -> {step})".replace("ID", "bigint"))


def mix(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, most: float = MOST_COPIES, seed: int = 11, residual: str = "part") -> DataFrame:
    """``(doc_id, source, size, source_size, target, taken, copies)`` per document row.

    ``size`` is the number of words (null text: 0). ``taken`` is copies * size, but for one document of each source:
    with ``residual='part'`` it takes a part of its words so that the source meets its target to the word; with
    ``'round'`` it is rounded to a whole copy. Documents without words take nothing (their copies follow the
    whole part of the rate, at least one). Rows that agree in doc_id, source and size are decided together and come
    back as often as they came in; a null doc_id is an id like any other; an empty table gives an empty result.
    Decisions need whole numbers as doc_id; other columns are not read.
    """
    sized = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "source", F.regexp_count(F.coalesce(F.col("text"), F.lit("")), F.lit(WORD)).cast("bigint").alias("size"))
    sizes = materialize(sized.groupBy("doc_id", "source", "size").agg(F.count("*").alias("n")), "sizes")
    per_row = sizes.select("source", (F.col("size") * F.col("n")).alias("size"), "n")
    targets = materialize(source_targets(per_row, weights, most), "targets")
    rated = sizes.join(targets.withColumnRenamed("source", "_s"), F.col("source").eqNullSafe(F.col("_s"))).drop("_s")
    rated = rated.withColumn("rate", F.when(F.col("source_size") > 0, F.least(F.lit(most), F.col("target") / F.col("source_size"))).otherwise(0.0))
    rated = rated.withColumn("base", F.floor("rate")).withColumn("p", F.col("rate") - F.col("base")).withColumn("open", (F.col("p") > 0) & (F.col("size") > 0))

    blocks = F.ceil(F.col("n_docs") / BLOCK)
    level = rated.where("open").select("source", blocks.alias("nb"), F.pmod(F.xxhash64("doc_id", "size", F.lit(seed)), blocks).alias("block"), F.struct(F.xxhash64(F.lit(seed), "doc_id", "size").alias("o"), F.col("doc_id").alias("id"), F.col("size").alias("w"), "n", "p").alias("x"))
    largest = targets.agg(F.max("n_docs")).first()[0] or 1
    settled, depth = [], 1 + max(0, math.ceil(math.log(max(1, math.ceil(largest / BLOCK)), BLOCK) - 1e-9))
    for k in range(depth + 1):
        folded = materialize(level.groupBy("source", "nb", "block").agg(F.collect_list("x").alias("xs")).select("source", "nb", "block", _fold("xs", seed, k).alias("f")), f"fold-{k}")
        settled.append(folded.select("source", F.explode("f.out").alias("x")).select("source", "x.id", "x.w", "x.n", F.col("x.up").cast("double").alias("part")))
        nb = F.ceil(F.col("nb") / BLOCK)
        level = folded.where("f.a IS NOT NULL").select("source", nb.alias("nb"), F.pmod(F.xxhash64("block", F.lit(seed + k + 1)), nb).alias("block"), F.col("f.a").alias("x"))
        if k == depth - 1:
            level = level.withColumns({"nb": F.lit(1).cast("bigint"), "block": F.lit(0).cast("bigint")})
    part = F.col("x.p") if residual == "part" else (F.expr(_uniform(str(seed), "x.id", "x.w")) < F.col("x.p")).cast("double")
    settled.append(level.select("source", "x.id", "x.w", "x.n", part.alias("part")))
    parts = settled[0]
    for s in settled[1:]:
        parts = parts.union(s)
    decided = parts.join(targets.withColumnRenamed("source", "_s"), F.col("source").eqNullSafe(F.col("_s"))).withColumn("rate", F.least(F.lit(most), F.col("target") / F.col("source_size")))
    cols = [F.col("id").alias("doc_id"), "source", F.col("w").alias("size"), "n", "source_size", "target", (F.floor("rate") + F.col("part")).alias("copies")]
    closed = rated.where("NOT open").select("doc_id", "source", "size", "n", "source_size", "target", F.when(F.col("size") > 0, F.col("base")).otherwise(F.greatest(F.lit(1), F.col("base"))).cast("double").alias("copies"))
    out = decided.select(*cols).union(closed).withColumn("taken", F.round(F.col("copies") * F.col("size")).cast("bigint"))
    return out.withColumn("_r", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("n")))).drop("_r", "n")


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The documents themselves, each as often as the mix takes it (whole copies)."""
    plan = mix(docs, residual="round", **options).groupBy("doc_id", "source", "size").agg(F.max("copies").cast("int").alias("_n"))
    plan = plan.select(F.col("doc_id").alias("_id"), F.col("source").alias("_src"), F.col("size").alias("_size"), "_n")
    sized = docs.withColumn("_words", F.regexp_count(F.coalesce(F.col("text"), F.lit("")), F.lit(WORD)).cast("bigint"))
    on = F.col("doc_id").cast("bigint").eqNullSafe(F.col("_id")) & F.col("source").eqNullSafe(F.col("_src")) & (F.col("_words") == F.col("_size"))
    return sized.join(plan, on).where("_n > 0").withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_n")))).select(*docs.columns)
