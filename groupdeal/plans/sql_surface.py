"""SQL surface: temporary functions that the optimiser inlines, table functions, and views of the clustered database."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from groupdeal.functions.residues import mass_sql
from groupdeal.settings import PROTON, RESIDUE_MASS, WATER, Settings


@udtf(returnType="seq string, missed int")
class DigestRows:
    """Peptides of one residue string with up to ``missed`` missed cleavages."""

    def eval(self, seq: str, missed: int):
        import re

        parts = [x for x in re.split(r"(?<=[KR])(?!P)", seq or "") if x]
        for k in range(missed + 1):
            for i in range(len(parts) - k):
                yield "".join(parts[i : i + k + 1]), k


@udtf(returnType="ion string, ordinal int, mz_ud bigint")
class FragmentRows:
    """The b and y ions of one unmodified peptide at charge 1; a null or single residue has none."""

    def eval(self, seq: str):
        masses = [RESIDUE_MASS[c] for c in seq or ""]
        for i in range(1, len(masses)):
            yield "b", i, sum(masses[:i]) + PROTON
            yield "y", i, sum(masses[-i:]) + WATER + PROTON


@udtf(returnType="rank bigint, leader_rank bigint, pos int")
class GroupRuns:
    """Runs of a leader and the rows after it within the absolute criterion, at the default size and distance.

    Takes ``TABLE(SELECT rank, seq, block ...) PARTITION BY block ORDER BY rank`` and starts anew in every partition:
    equal to the exact grouping only where a partition holds the whole order (``grouping.group`` has no such bound).
    """

    def __init__(self):
        self.leader, self.first, self.n = None, None, 0

    def eval(self, row):
        s = Settings()
        seq, rank = row["seq"], row["rank"]
        if self.leader is None or self.n == s.max_group_size or _distance(self.leader, seq) > max(s.d_abs, len(seq) // 2):
            self.leader, self.first, self.n = seq, rank, 0
        yield rank, self.first, self.n
        self.n += 1


def _distance(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        left, row = row, [i]
        for j, y in enumerate(b, 1):
            row.append(min(left[j] + 1, row[-1] + 1, left[j - 1] + (x != y)))
    return row[-1]


def load_imbalance_agg(t: pd.Series) -> float:
    """Load imbalance of the work of all parts of a group; ``measures.load_imbalance`` is the native form."""
    mean = t.mean()
    return float((t.max() - mean) / mean) if mean > 0 else 0.0


def register(spark: SparkSession, views: dict[str, DataFrame] | None = None) -> None:
    """Create ``deal_chunk(rank, n, p)``, ``deal_cyclic(rank, p)``, ``residue_mass(seq)``, ``digest_tvf(seq, missed)``,
    ``fragments_tvf(seq)``, ``group_runs(TABLE ...)``, ``load_imbalance_agg(t)`` and the given views (clustered,
    mapping, index, queries)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION deal_chunk(r BIGINT, n BIGINT, p INT) RETURNS INT RETURN CAST(r * p div n AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION deal_cyclic(r BIGINT, p INT) RETURNS INT RETURN CAST(pmod(r, p) AS INT)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION residue_mass(s STRING) RETURNS BIGINT RETURN {mass_sql('s')}")
    spark.udtf.register("digest_tvf", DigestRows)
    spark.udtf.register("fragments_tvf", FragmentRows)
    spark.udtf.register("group_runs", GroupRuns)
    spark.udf.register("load_imbalance_agg", pandas_udf(load_imbalance_agg, "double"))
    for name, df in (views or {}).items():
        df.createOrReplaceTempView(name)
