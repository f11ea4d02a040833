"""Quality rules with risk-controlled cutoffs.

Every rule is a statistic of the whole text that grows as the text gets worse. For each stratum (band of word
counts) a third of the labelled good documents and all labelled bad ones order the cutoffs of all rules into one
path of ever stricter rule sets. The other good documents, which had no part in the order, test the path from mild
to sharp: an exact binomial test of the joint loss of each rule set, stopped at the first set that is not proved.
Since a stricter set loses no less, only the first untrue set can be accepted wrongly, so every test has the whole
level of its stratum (``delta`` over the strata), and with probability 1 - ``delta`` no stratum loses more than
``alpha`` of its good documents. Without enough labels no rule acts in a stratum.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from groupdeal.llm.common import keep_columns, materialize, words_of

#: Lower bounds of the strata, in words.
STRATA = (0, 60, 200, 800)
#: Rule: (expression over the statistics, grid of cutoffs from sharp to mild).
RULES = {
    "symbols": ("n_symbols / greatest(word_chars, 1)", (0.005, 0.01, 0.02, 0.03, 0.05, 0.1, 0.2)),
    "dup_lines": ("n_dup_lines / greatest(n_lines, 1)", (0.02, 0.05, 0.1, 0.15, 0.2, 0.3, 0.5)),
    "repeats": ("n_repeat_words / greatest(n_words, 1)", (0.02, 0.05, 0.08, 0.12, 0.16, 0.2, 0.25)),
    "capitals": ("n_upper / greatest(word_chars, 1)", (0.1, 0.15, 0.2, 0.3, 0.5, 0.7)),
    "shouts": ("n_shout / greatest(n_words, 1)", (0.01, 0.02, 0.05, 0.1, 0.3)),
    "long_words": ("word_chars / greatest(n_words, 1)", (7.5, 8.0, 9.0, 10.0, 12.0, 15.0)),
    "short_words": ("-word_chars / greatest(n_words, 1)", (-4.0, -3.7, -3.3, -3.0, -2.5, -2.0)),
}
#: Columns of the result besides the document's own.
STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
RESULT = {*STATS, "n_lines", "n_upper", "n_shout", "base_failed", "stratum", "kept", "failed_rules"}


def _removed(text: Column, pattern: str) -> Column:
    return (F.length(text) - F.length(F.regexp_replace(text, pattern, ""))).cast("long")


def with_statistics(docs: DataFrame) -> DataFrame:
    """``docs`` plus the statistics of each whole text (null text: no words). Hash arrays stay inside a row.

    Words in repeated 8-word windows: word hashes are combined pairwise over distances 1, 2 and 4 into window
    hashes; only texts that repeat one sort them and take the union of the windows.
    """
    docs = keep_columns(docs, RESULT)
    own = [F.col(f"`{c}`") for c in docs.columns]
    text = F.coalesce(F.col("text"), F.lit(""))
    d = docs.select(*own, words_of(F.col("text")).alias("_w"), F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")).alias("_l"))
    d = d.select(
        *own,
        F.size("_w").cast("long").alias("n_words"),
        F.aggregate("_w", F.lit(0).cast("long"), lambda a, w: a + F.length(w)).alias("word_chars"),
        _removed(text, "[#*$%&|<>]").alias("n_symbols"),
        F.size("_l").cast("long").alias("n_lines"),
        (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long").alias("n_dup_lines"),
        _removed(text, r"\p{Lu}").alias("n_upper"),
        _removed(text, "[!?]").alias("n_shout"),
        F.when(F.size("_w") > 8, F.transform("_w", lambda w: F.xxhash64(w))).otherwise(F.expr("array(0L)")).alias("_h"),
    )
    stats = ["n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_upper", "n_shout"]
    for step in (1, 2, 4):
        d = d.select(*own, *stats, F.expr(f"CASE WHEN n_words > 8 THEN zip_with(slice(_h, 1, size(_h) - {step}), slice(_h, {step + 1}, size(_h) - {step}), (x, y) -> xxhash64(x, y)) ELSE _h END AS _h"))
    d = d.select(*own, *stats, F.expr("CASE WHEN n_words > 8 AND size(array_distinct(_h)) < size(_h) THEN array_sort(transform(_h, (x, i) -> struct(x AS h, i AS p))) ELSE cast(array() AS array<struct<h: bigint, p: int>>) END AS _s"))
    d = d.select(*own, *stats, F.expr("CASE WHEN size(_s) > 0 THEN array_sort(filter(transform(_s, (x, i) -> CASE WHEN (i > 0 AND _s[greatest(i - 1, 0)].h = x.h) OR (i < size(_s) - 1 AND _s[least(i + 1, size(_s) - 1)].h = x.h) THEN x.p END), x -> x IS NOT NULL)) ELSE cast(array() AS array<int>) END AS _p"))
    covered = F.expr("aggregate(_p, named_struct('n', 0L, 'last', -8), (a, p) -> named_struct('n', a.n + least(8, p - a.last), 'last', p), a -> a.n)")
    d = d.select(*own, *stats, covered.alias("n_repeat_words"))
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    band = F.lit(0)
    for k, low in enumerate(STRATA[1:], 1):
        band = F.when(F.col("n_words") >= low, k).otherwise(band)
    return d.withColumns({"base_failed": failed, "stratum": band})


def binomial_tail(k: int, n: int, p: float) -> float:
    """Exact P(X <= k) for X ~ Binomial(n, p)."""
    if k >= n:
        return 1.0
    logs = [math.lgamma(n + 1) - math.lgamma(i + 1) - math.lgamma(n - i + 1) + i * math.log(p) + (n - i) * math.log1p(-p) for i in range(k + 1)]
    top = max(logs)
    return min(1.0, math.exp(top) * math.fsum(math.exp(x - top) for x in logs))


def provable(k: int, n: int, alpha: float, level: float) -> bool:
    """Whether ``k`` losses among ``n`` good documents prove a loss rate below ``alpha`` at ``level``."""
    return n > 0 and k < alpha * n and binomial_tail(k, n, alpha) <= level


def label_levels(stats: DataFrame, labels: DataFrame) -> DataFrame:
    """``(stratum, role, levels, n)`` of the labelled documents that pass the base rules.

    ``levels`` holds the number of cutoffs exceeded by rule; the role is ``bad``, ``order`` or ``test``, and rows of a
    document share it. A document labelled both good and bad counts as both. The number of rows is bounded by the
    grids, not by the labels.
    """
    known = labels.where("quality IN (0, 1)").select(F.col("doc_id").alias("_id"), "quality").distinct()
    role = F.when(F.col("quality") == 0, "bad").when(F.pmod(F.xxhash64("doc_id", F.lit("quality-order")), F.lit(3)) == 0, "order").otherwise("test")
    levels = F.array(*[sum((F.expr(f"CAST({e} > {c} AS int)") for c in grid), F.lit(0)) for e, grid in RULES.values()])
    return stats.where("NOT base_failed").join(known, F.col("doc_id") == F.col("_id")).groupBy("stratum", role.alias("role"), levels.alias("levels")).agg(F.count("*").alias("n"))


def most_losses(n: int, alpha: float, level: float) -> int:
    """The most losses among ``n`` good documents that still prove a loss rate below ``alpha``; -1 if none does."""
    lo, hi = -1, n
    while hi - lo > 1:
        mid = (lo + hi) // 2
        lo, hi = (mid, hi) if provable(mid, n, alpha, level) else (lo, mid)
    return lo


def _lost(levels: np.ndarray, places: list[int]) -> np.ndarray:
    """Which rows of ``levels`` fail a rule set; a rule whose place is the length of its grid is off."""
    return (levels > np.array(places)).any(axis=1)


def stricter_sets(levels: np.ndarray, bad: np.ndarray, good: np.ndarray, most: float) -> list[list[int]]:
    """Rule sets as places in the grids, each one cutoff stricter than the one before.

    Next comes the cutoff with the fewest good documents lost for the bad ones caught, by way of the milder cutoffs
    of its rule; cutoffs that would bring the share of lost good documents above ``most`` are left out.
    """
    places, path = [len(grid) for _, grid in RULES.values()], []
    while True:
        out, options = _lost(levels, places), []
        for r, now in enumerate(places):
            for place in range(now):
                new = ~out & (levels[:, r] > place)
                if good[out | new].sum() <= most * good.sum():
                    options.append(((good[new].sum() + 1) / (bad[new].sum() + 1), r, -place))
        if not options:
            return path
        _, r, place = min(options)
        for step in range(places[r] - 1, -place - 1, -1):
            places = [*places[:r], step, *places[r + 1 :]]
            path.append(places)


def risk_controlled_cutoffs(stats: DataFrame, labels: DataFrame, alpha: float = 0.02, delta: float = 0.05) -> dict[int, dict[str, float]]:
    """Cutoffs by stratum and rule. Counts come from one aggregate over all labels; rows of distinct levels reach the driver."""
    rows = label_levels(stats, labels).collect()
    level = delta / len(STRATA)
    found: dict[int, dict[str, float]] = {}
    for stratum in sorted({r["stratum"] for r in rows}):
        own = [r for r in rows if r["stratum"] == stratum]
        levels = np.array([r["levels"] for r in own])
        n = {role: np.array([r["n"] * (r["role"] == role) for r in own]) for role in ("bad", "order", "test")}
        tests = int(n["test"].sum())
        if (most := most_losses(tests, alpha, level)) < 0:
            continue
        proved = None
        for places in stricter_sets(levels, n["bad"], n["order"], most / tests):
            if n["test"][_lost(levels, places)].sum() > most:
                break
            proved = places
        if proved:
            found[stratum] = {rule: grid[i] for (rule, (_, grid)), i in zip(RULES.items(), proved, strict=True) if i < len(grid)}
    return found


def verdicts(stats: DataFrame, cutoffs: dict[int, dict[str, float]]) -> DataFrame:
    failed = [F.when(F.expr(f"stratum = {s} AND {RULES[r][0]} > {c}"), r) for s, by in sorted(cutoffs.items()) for r, c in by.items()]
    d = stats.withColumn("failed_rules", F.filter(F.array(*failed, F.lit(None).cast("string")), lambda x: x.isNotNull()))
    return d.withColumn("kept", ~F.col("base_failed") & (F.size("failed_rules") == 0))


def quality_rules(docs: DataFrame, labels: DataFrame, alpha: float = 0.02, delta: float = 0.05, columns: list[str] | None = None) -> DataFrame:
    """Documents with their statistics, ``base_failed``, ``failed_rules`` and ``kept``.

    ``columns`` names the document columns to carry (default all). Null or empty text: no words, ``base_failed``.
    Repeated rows get equal verdicts; labels of unknown documents count for nothing; without enough labels only
    the base rules act; input columns named like a result are replaced; an empty table gives an empty result.
    """
    d = with_statistics(docs)
    d = d.select(*[c for c in d.columns if columns is None or c in columns or c in RESULT])
    stats = materialize(d, "quality-stats")
    return verdicts(stats, risk_controlled_cutoffs(stats, labels, alpha, delta))
