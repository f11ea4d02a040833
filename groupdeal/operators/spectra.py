"""Theoretical spectra, modified variants and query spectra; all m/z are whole micro-daltons."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from groupdeal.functions.residues import ladder, prefix_masses
from groupdeal.operators.ordering import prefix_sum
from groupdeal.settings import MODIFICATIONS, PROTON


def expand_variants(df: DataFrame, mods: dict[str, int] | None = None, most: int = 5) -> DataFrame:
    """Modified forms of every peptide: ``variant_no`` (0: unmodified), ``mods`` array of (pos, delta_ud), ``mass_ud``.

    Subsets of modifiable positions grow position by position; those with ``most`` members stop growing. Other
    columns, the group among them, are those of the base peptide.
    """
    mods = MODIFICATIONS if mods is None else mods
    if not mods or most < 1:
        return df.withColumns({"variant_no": F.lit(0), "mods": F.expr("cast(array() AS array<struct<pos: int, delta_ud: bigint>>)")})
    table = "map(" + ", ".join(f"'{r}', {m}L" for r, m in mods.items()) + ")"
    sites = F.expr(f"filter(transform(split(seq, ''), (c, i) -> named_struct('pos', i, 'delta_ud', element_at({table}, c))), x -> x.delta_ud IS NOT NULL)")
    d = df.withColumn("_sites", sites)
    grown = F.expr(f"aggregate(_sites, array(cast(array() AS array<struct<pos: int, delta_ud: bigint>>)), (a, s) -> concat(a, transform(filter(a, x -> size(x) < {most}), x -> concat(x, array(s)))))")
    if most == 1:  # the same, without growing
        grown = F.expr("concat(array(cast(array() AS array<struct<pos: int, delta_ud: bigint>>)), transform(_sites, s -> array(s)))")
    d = d.withColumn("_v", grown).drop("_sites").select("*", F.posexplode("_v").alias("variant_no", "mods")).drop("_v")
    return d.withColumn("mass_ud", F.col("mass_ud") + F.expr("aggregate(mods, 0L, (a, m) -> a + m.delta_ud)"))


def number_entries(grouped: DataFrame, mods: dict[str, int], most: int, partitions: int | None = None) -> DataFrame:
    """Variants in clustered order: ``base_rank`` and a dense ``rank`` over entries, ``group_id`` of the base.

    ``partitions`` deals the peptides before they become entries.
    """
    counted = prefix_sum(grouped, entries_of(mods, most), "_first")
    if partitions:
        counted = counted.repartition(partitions, "rank")
    return expand_variants(counted, mods, most).withColumn("base_rank", F.col("rank")).withColumn("rank", F.col("_first") + F.col("variant_no")).drop("_first")


def _factorial(n: int) -> int:
    return 1 if n < 2 else n * _factorial(n - 1)


def residue_shifts() -> Column:
    """Extra mass of every residue of a modified sequence."""
    return F.expr("transform(sequence(0, length(seq) - 1), i -> aggregate(filter(mods, m -> m.pos = i), 0L, (a, m) -> a + m.delta_ud))")


def entries_of(mods: dict[str, int], most: int) -> Column:
    """How many entries, unmodified and modified, a peptide makes: a closed form, no variant is made."""
    k = "(length(seq) - length(translate(seq, '{}', '')))".format("".join(mods)) if mods else "0"
    terms = [" * ".join(f"({k} - {i})" for i in range(j)) + f" div {_factorial(j)}" for j in range(1, most + 1)]
    return F.expr("1L" + "".join(f" + CASE WHEN {k} >= {j} THEN CAST({t} AS bigint) ELSE 0 END" for j, t in enumerate(terms, 1)))


def fragments(df: DataFrame, series: tuple[str, ...] = ("b", "y"), charge: int = 1, keep: tuple[str, ...] = ("rank",)) -> DataFrame:
    """Fragment peaks ``(*keep, ion, ordinal, z, mz_ud)``; modified residues shift their ladder if ``mods`` is there."""
    shifts = None
    if "mods" in df.columns:
        df, shifts = df.withColumn("_x", residue_shifts()), "_x"
    d = df.where(F.length("seq") > 1).withColumn("_p", prefix_masses("seq", shifts))
    # one generator over all series, not a union: the partitioning of the entries survives
    peaks = ", ".join(f"transform({ladder('_p', s)}, (m, i) -> named_struct('ion', '{s}', 'ordinal', i + 1, 'z', {z}, 'mz_ud', (m + {(z - 1) * PROTON}L) div {z}))" for s in series for z in range(1, charge + 1))
    return d.select(*keep, F.inline(F.expr(f"concat({peaks})")))


def draw(seq: str, salt: str, width: int = 4) -> Column:
    """A whole number from md5, equal in every engine."""
    return F.conv(F.substring(F.md5(F.expr(f"concat({seq}, '|', {salt})")), 1, width), 16, 10).cast("int")


def query_spectra(peptides: DataFrame, drop: int = 51, shift_ud: int = 40_000, noise: int = 20) -> DataFrame:
    """Deterministic noisy spectra of peptides, one peak a row: ``(query_id, seq, precursor_ud, mz_ud, inten)``.

    A fragment is dropped when its hash byte is below ``drop``; the others shift by at most ``shift_ud``; ``noise``
    further peaks fall anywhere between 100 and about 1400 Da.
    """
    salt = "concat(ion, cast(ordinal AS string))"
    real = fragments(peptides, keep=("query_id", "seq", "mass_ud"))
    real = real.where(draw("seq", f"concat('d', {salt})", 2) >= drop).select("query_id", "seq", "mass_ud", (F.col("mz_ud") + (draw("seq", f"concat('s', {salt})") % (2 * shift_ud + 1) - shift_ud)).alias("mz_ud"), (1 + draw("seq", f"concat('i', {salt})") % 1000).cast("double").alias("inten"))
    fake = peptides.select("query_id", "seq", "mass_ud", F.explode(F.sequence(F.lit(1), F.lit(noise))).alias("k"))
    fake = fake.select("query_id", "seq", "mass_ud", (F.lit(100_000_000) + draw("seq", "concat('m', cast(k AS string))").cast("long") * 20_000).alias("mz_ud"), (1 + draw("seq", "concat('j', cast(k AS string))") % 300).cast("double").alias("inten"))
    return real.union(fake).select("query_id", "seq", (F.col("mass_ud") + PROTON).alias("precursor_ud"), "mz_ud", "inten")


def top_peaks(peaks: DataFrame, k: int = 100) -> DataFrame:
    """The ``k`` most intense peaks of every query (ties: smaller m/z first), from arrays of one query each."""
    g = peaks.groupBy("query_id", "precursor_ud").agg(F.array_sort(F.collect_list(F.struct((-F.col("inten")).alias("o"), "mz_ud", "inten"))).alias("xs"))
    return g.select("query_id", "precursor_ud", F.explode(F.slice("xs", 1, k)).alias("x")).select("query_id", "precursor_ud", "x.mz_ud", "x.inten")
