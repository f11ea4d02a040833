"""DuckDB SQL that gives the rows of the registered queries on the same tables."""

from __future__ import annotations

import math

from groupdeal.functions.residues import mass_sql
from groupdeal.operators.policies import slots
from groupdeal.settings import MODIFICATION_SETS, MODIFICATIONS, PROTON, RESIDUE_MASS, WATER

P = 16
_MASS = "MAP {" + ", ".join(f"'{r}': {m}::BIGINT" for r, m in RESIDUE_MASS.items()) + "}"
_DELTA = "MAP {" + ", ".join(f"'{r}': {m}::BIGINT" for r, m in MODIFICATIONS.items()) + "}"
_SITES = "".join(MODIFICATIONS)


def _cut(name: str, source: str, key: str, proline: bool = True) -> str:
    marked = r"regexp_replace(seq, '([KR])', '\1|', 'g')"
    if proline:
        marked = f"replace({marked}, '|P', 'P')"
    letters = "translate(upper(regexp_replace(coalesce(text, ''), '[^A-Za-z]', '', 'g')), 'BJOUXZ', 'NLKCAQ')"
    return f"{name}_res AS (SELECT {key} AS protein_id, {letters} AS seq FROM {source}), {name}_cut AS (SELECT protein_id, list_filter(string_split({marked}, '|'), lambda x: x <> '') AS f FROM {name}_res)"


def _occ(name: str, missed: int = 0) -> str:
    runs = " UNION ALL ".join(f"SELECT protein_id, unnest(list_transform(range(1, len(f) - {k} + 1), lambda i: array_to_string(f[i:i + {k}], ''))) AS seq FROM {name}_cut WHERE len(f) > {k}" for k in range(missed + 1))
    return f"{name}_all AS ({runs}), {name}_mass AS (SELECT protein_id, seq, length(seq) AS len, {mass_sql('seq')} AS mass_ud FROM {name}_all WHERE length(seq) BETWEEN 6 AND 40), {name}_occ AS (SELECT * FROM {name}_mass WHERE mass_ud BETWEEN 100000000 AND 5000000000)"


DOCS = f"{_cut('d', 'documents', 'doc_id')}, {_occ('d')}"
PEP = f"{DOCS}, pep AS (SELECT DISTINCT seq, len, mass_ud FROM d_occ)"
_ORDERED = "ranked AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY len, seq) - 1 AS rank, count(*) OVER () AS n FROM pep)"
RANKED = f"{PEP}, {_ORDERED}"
PEP2 = f"{_cut('d', 'documents', 'doc_id')}, {_occ('d', 2)}, pep AS (SELECT DISTINCT seq, len, mass_ud FROM d_occ)"
RANKED2 = f"{PEP2}, {_ORDERED}"


def _groups(source: str, fails: str) -> str:
    """Greedy groups of ``source(seq, rank, n)`` by hopping from leader to leader."""
    return f"""nxt AS MATERIALIZED (SELECT a.rank, any_value(a.n) AS n, a.rank + coalesce(min(CASE WHEN {fails} THEN b.rank - a.rank END), least(20, any_value(a.n) - a.rank)) AS nxt
        FROM {source} a LEFT JOIN (SELECT r.*, r.rank - k AS base FROM {source} r, (SELECT unnest(range(1, 20)) AS k)) b ON b.base = a.rank GROUP BY a.rank),
    walk AS (SELECT 0::BIGINT AS rank UNION ALL SELECT x.nxt FROM walk w JOIN nxt x ON x.rank = w.rank WHERE x.nxt < x.n),
    grp AS MATERIALIZED (SELECT rank AS start_rank, row_number() OVER (ORDER BY rank) - 1 AS group_id FROM walk),
    grouped AS MATERIALIZED (SELECT r.*, g.group_id, (r.rank - g.start_rank)::INT AS pos FROM {source} r ASOF JOIN grp g ON r.rank >= g.start_rank)"""


_CRIT1 = "levenshtein(a.seq, b.seq) > greatest(2, length(b.seq) // 2)"


def _crit2(percent: int = 86) -> str:
    return f"levenshtein(a.seq, b.seq) > ({percent} * greatest(length(a.seq), length(b.seq))) // 100"


GROUPED = f"{RANKED}, {_groups('ranked', _crit2())}"
_HASH = "('0x' || substr(md5({}), 1, 7))::BIGINT"
_CHUNK = f"(rank * {P} // n)::INT"


def _dealt(name: str, part: str) -> str:
    return f"{name} AS (SELECT *, {part} AS part_id FROM ranked)"


SHUFFLED = f"shuffled AS (SELECT *, row_number() OVER (ORDER BY md5('1|' || seq), rank) - 1 AS r FROM ranked), random AS (SELECT * EXCLUDE (r), (r * {P} // n)::INT AS part_id FROM shuffled)"
POLICIES = f"{_dealt('chunk', _CHUNK)}, {_dealt('cyclic', f'(rank % {P})::INT')}, {SHUFFLED}"


def _frag(name: str, source: str, keep: str) -> str:
    return f"""{name}_ms AS (SELECT *, list_transform(string_split(seq, ''), lambda c: {_MASS}[c]) AS ms FROM {source}),
    {name}_o AS (SELECT *, unnest(range(1, len(ms))) AS ordinal FROM {name}_ms),
    {name} AS (SELECT {keep}, 'b' AS ion, ordinal, (list_sum(ms[1:ordinal]) + {PROTON})::BIGINT AS mz_ud FROM {name}_o
        UNION ALL SELECT {keep}, 'y', ordinal, (list_sum(ms[len(ms) - ordinal + 1:len(ms)]) + {WATER + PROTON})::BIGINT FROM {name}_o)"""


def _spectra(source: str, key: str, where: str = "", noise: int = 20) -> str:
    draw = lambda salt, width=4: f"('0x' || substr(md5(seq || '|' || {salt}), 1, {width}))::INT"
    salt = "ion || ordinal::VARCHAR"
    return f"""{_cut('q', source, key)}, {_occ('q')}, qpep AS MATERIALIZED (SELECT seq, len, mass_ud, row_number() OVER (ORDER BY len, seq) - 1 AS query_id FROM (SELECT DISTINCT seq, len, mass_ud FROM q_occ {where})),
    {_frag('qf', 'qpep', 'query_id, seq, mass_ud')},
    spec AS MATERIALIZED (
        SELECT query_id, mass_ud + {PROTON} AS precursor_ud, mz_ud + ({draw(f"'s' || {salt}")} % 80001 - 40000) AS mz_ud, (1 + {draw(f"'i' || {salt}")} % 1000)::DOUBLE AS inten FROM qf WHERE {draw(f"'d' || {salt}", 2)} >= 51
        UNION ALL SELECT query_id, mass_ud + {PROTON}, 100000000 + {draw("'m' || k::VARCHAR")}::BIGINT * 20000, (1 + {draw("'j' || k::VARCHAR")} % 300)::DOUBLE FROM qpep, (SELECT unnest(range(1, {noise + 1})) AS k)),
    peaks AS MATERIALIZED (SELECT query_id, precursor_ud, mz_ud, inten FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY inten DESC, mz_ud) AS i FROM spec) WHERE i <= 100)"""


BENCH = _spectra("benchmark", "item_id")
IONS = f"{_frag('f', 'ranked', 'rank, mass_ud')}, posts AS MATERIALIZED (SELECT rank, mass_ud, mz_ud, mz_ud // 10000 AS bin FROM f)"
_NEAR = "q AS MATERIALIZED (SELECT query_id, precursor_ud, mz_ud AS q_mz, mz_ud // 10000 + k AS bin FROM peaks, (SELECT unnest(range({}, {})) AS k))"


def _hits(where: str = "TRUE", wide: int = 5, count: str = "count(*)") -> str:
    return f"{IONS}, {_NEAR.format(-wide, wide + 1)}, hit AS MATERIALIZED (SELECT query_id, rank, {count} AS shared FROM posts JOIN q USING (bin) WHERE {where} GROUP BY query_id, rank)"


SEARCH = f"{RANKED}, {BENCH}, {_hits()}, found AS MATERIALIZED (SELECT * FROM hit WHERE shared >= 4)"


def _search(hits: str, least: int = 4) -> str:
    return f"WITH {RANKED}, {BENCH}, {hits} SELECT query_id, (rank % {P})::INT AS part_id, count(*) AS n, sum(shared)::BIGINT AS shared, sum(rank // {P})::BIGINT AS locals FROM hit WHERE shared >= {least} GROUP BY ALL"


def _work(spectra: str = BENCH, source: str = RANKED, hits: str = "") -> str:
    return f"""{source}, {spectra}, {hits or _hits()}, per AS (SELECT rank, count(*) FILTER (shared >= 4) AS candidates, sum(shared) AS postings FROM hit GROUP BY rank),
    work AS MATERIALIZED (SELECT r.*, coalesce(candidates, 0)::BIGINT AS candidates, coalesce(postings, 0)::BIGINT AS postings, 2 * (length(seq) - 1) AS ions FROM ranked r LEFT JOIN per USING (rank))"""


def _li(source: str, keys: str, p: int = P) -> str:
    """Load imbalance of ``source(keys, part_id, t)``; absent parts count 0."""
    lead = f"{keys}, " if keys else ""
    group = f"GROUP BY {keys}" if keys else ""
    return f"""SELECT {lead}{p}::BIGINT AS parts, sum(t) / {p} AS t_avg, max(t) AS t_max, max(t) - sum(t) / {p} AS dt_max, CASE WHEN sum(t) > 0 THEN (max(t) - sum(t) / {p}) / (sum(t) / {p}) ELSE 0 END AS li,
        {p} * (max(t) - sum(t) / {p}) AS wasted, CASE WHEN sum(t) > 0 THEN {p} * (max(t) - sum(t) / {p}) / (sum(t) / {p}) ELSE 0 END AS degradation FROM {source} {group}"""


PARTS = {
    "chunk": f"SELECT *, {_CHUNK} AS part_id FROM work",
    "chunk_lex": f"SELECT *, ((row_number() OVER (ORDER BY seq) - 1) * {P} // n)::INT AS part_id FROM work",
    "cyclic": f"SELECT *, (rank % {P})::INT AS part_id FROM work",
    "random": f"SELECT *, ((row_number() OVER (ORDER BY md5('1|' || seq), rank) - 1) * {P} // n)::INT AS part_id FROM work",
    "random_entry": f"SELECT *, ((row_number() OVER (ORDER BY md5('1|' || rank::VARCHAR), rank) - 1) * {P} // n)::INT AS part_id FROM work",
    "serpentine": f"SELECT *, (CASE WHEN (rank // {P}) % 2 = 0 THEN rank % {P} ELSE {P} - 1 - rank % {P} END)::INT AS part_id FROM work",
    "hash": f"SELECT *, ({_HASH.format('seq')} % {P})::INT AS part_id FROM work",
}


def _long(names: list[str]) -> str:
    dealt = " UNION ALL BY NAME ".join(f"SELECT '{n}' AS policy, part_id, candidates, postings, ions FROM ({PARTS[n]})" for n in names)
    return f"dealt AS ({dealt}), long AS (SELECT policy, part_id, measure, sum(t)::DOUBLE AS t FROM (UNPIVOT dealt ON candidates, postings, ions INTO NAME measure VALUE t) GROUP BY ALL)"


def _policy_li(names: list[str], spectra: str = BENCH) -> str:
    return f"WITH {_work(spectra)}, {_long(names)} {_li('long', 'policy, measure')}"


ALL = [x for x in PARTS if x != "random_entry"]
_PER = "SELECT '{}' AS policy, part_id, count(*) AS n, avg(len) AS mean_len, avg(mass_ud) AS mean_mass, sum(2 * (len - 1))::BIGINT AS n_ions FROM {} GROUP BY part_id"
_BEST = "best AS (SELECT query_id, rank AS entry_rank, shared, row_number() OVER (PARTITION BY query_id ORDER BY shared DESC, rank) AS place FROM found)"
_PROFILE_PARTS = " UNION ALL ".join(_PER.format(x, x) for x in ("chunk", "cyclic", "random"))


def _spread(name: str, part: str) -> str:
    return f"SELECT '{name}' AS policy, hi - CASE WHEN parts < {P} THEN 0 ELSE lo END AS spread, count(*) AS n_groups FROM (SELECT group_id, max(c) AS hi, min(c) AS lo, count(*) AS parts FROM (SELECT group_id, {part} AS part_id, count(*) AS c FROM gs GROUP BY ALL) GROUP BY group_id) GROUP BY ALL"


_GS = f"gs AS (SELECT g.*, row_number() OVER (ORDER BY md5('1|' || seq), rank) - 1 AS r FROM grouped g)"
_PER_GROUP = f"SELECT rank, ((row_number() OVER (PARTITION BY group_id ORDER BY md5('1|' || seq)) - 1) * {P} // count(*) OVER (PARTITION BY group_id)) AS base, group_id FROM grouped"


def _qspread(name: str, part: str) -> str:
    return f"SELECT '{name}' AS policy, count(*) AS n_queries, round(avg(ratio), 9) AS mean_ratio, round(min(ratio), 9) AS min_ratio, round(max(ratio), 9) AS max_ratio FROM (SELECT query_id, max(c) * {P} / sum(c) AS ratio FROM (SELECT query_id, {part} AS part_id, count(*) AS c FROM m GROUP BY ALL) GROUP BY query_id)"


_BY_PARTS = " UNION ALL ".join(f"SELECT 'cyclic' AS run, {p} AS p, max(t)::DOUBLE AS t FROM (SELECT rank % {p} AS part, sum(postings) AS t FROM work GROUP BY 1)" for p in (1, 2, 4, 8, 16))


def _count(most: int) -> str:
    """Entries of a peptide with ``k`` modifiable residues."""
    return " + ".join(["1", *(f"CASE WHEN k >= {j} THEN ({' * '.join(f'(k - {i})' for i in range(j))}) // {math.factorial(j)} ELSE 0 END" for j in range(1, most + 1))])


_GROWTH = [("none", 0), *((name, k) for name in ("M", "M+NQ", "all") for k in (1, 2, 5))]
_SIZES = " UNION ALL ".join(
    f"SELECT '{name}-{most}' AS run, sum({_count(most)}) AS n_entries, sum(({_count(most)}) * 2 * (len - 1)) AS n_ions FROM (SELECT len, length(seq) - length({f"translate(seq, '{MODIFICATION_SETS[name]}', '')" if most else 'seq'}) AS k FROM pep)" for name, most in _GROWTH
)


def _modified(letters: str, most: int) -> tuple[str, str]:
    """Entries with at most ``most`` (1 or 2) modified residues as ``ranked``, and their hits."""
    listed = ", ".join(f"'{c}'" for c in letters)
    pairs = "UNION ALL SELECT b.base_rank, b.i, a.i, b.pos, b.delta, a.pos, a.delta FROM site a JOIN site b ON a.base_rank = b.base_rank AND a.i < b.i" if most > 1 else ""
    shift = lambda k: f"CASE WHEN (ion = 'b' AND p{k} < ordinal) OR (ion = 'y' AND p{k} >= len - ordinal) THEN d{k} ELSE 0 END"
    entries = f"""{RANKED.replace('ranked AS', 'base AS')},
    site AS MATERIALIZED (SELECT base_rank, pos, {_DELTA}[letter] AS delta, row_number() OVER (PARTITION BY base_rank ORDER BY pos) AS i FROM (SELECT base_rank, pos, seq[pos + 1] AS letter FROM (SELECT rank AS base_rank, seq, unnest(range(0, len)) AS pos FROM base)) WHERE letter IN ({listed})),
    var AS (SELECT rank AS base_rank, 0 AS hi, 0 AS lo, NULL::BIGINT AS p1, 0::BIGINT AS d1, NULL::BIGINT AS p2, 0::BIGINT AS d2 FROM base UNION ALL SELECT base_rank, i, 0, pos, delta, NULL, 0 FROM site {pairs}),
    ranked AS MATERIALIZED (SELECT b.seq, b.len, b.mass_ud + d1 + d2 AS mass_ud, base_rank, b.n AS n_bases, p1, d1, p2, d2, row_number() OVER (ORDER BY base_rank, hi, lo) - 1 AS rank, count(*) OVER () AS n FROM var v JOIN base b ON b.rank = v.base_rank)"""
    posts = f"{_frag('f', 'base', 'rank AS base_rank')}, posts AS MATERIALIZED (SELECT r.rank, (mz_ud + {shift(1)} + {shift(2)}) // 10000 AS bin FROM ranked r JOIN f USING (base_rank))"
    return entries, f"{posts}, {_NEAR.format(-5, 6)}, hit AS MATERIALIZED (SELECT query_id, rank, count(*) AS shared FROM posts JOIN q USING (bin) GROUP BY query_id, rank)"


def _grown(letters: str, most: int) -> str:
    entries, hits = _modified(letters, most)
    return f"WITH {_work(BENCH, entries, hits)}, {_long(['chunk', 'cyclic', 'random_entry'])} SELECT * REPLACE (replace(policy, '_entry', '') AS policy) FROM ({_li('long', 'policy, measure')})"


def _units(letters: str) -> str:
    entries, hits = _modified(letters, 1)
    parts = {"chunk_entry": _CHUNK, "chunk_peptide": f"(base_rank * {P} // n_bases)::INT", "cyclic_entry": f"(rank % {P})::INT", "cyclic_peptide": f"(base_rank % {P})::INT"}
    dealt = " UNION ALL ".join(f"SELECT '{k}' AS policy, {v} AS part_id, candidates, postings, ions FROM work" for k, v in parts.items())
    return f"WITH {_work(BENCH, entries, hits)}, {_melt(dealt)} {_li('long', 'policy, measure')}"


def _melt(dealt: str, keys: str = "policy") -> str:
    return f"dealt AS ({dealt}), long AS (SELECT {keys}, part_id, measure, sum(t)::DOUBLE AS t FROM (UNPIVOT dealt ON candidates, postings, ions INTO NAME measure VALUE t) GROUP BY ALL)"


def _orders() -> str:
    first = "first AS (SELECT seq, min(struct_pack(p := protein_id, i := i)) AS f FROM (SELECT protein_id, unnest(f) AS seq, generate_subscripts(f, 1) AS i FROM d_cut) GROUP BY seq)"
    keys = {"given": "f, rank", "length_lex": "rank", "lex": "seq", "hash": "md5('7|' || seq), rank"}
    ranks = " UNION ALL ".join(f"SELECT '{k}' AS input_order, row_number() OVER (ORDER BY {v}) - 1 AS rank, n, candidates, postings, ions FROM work JOIN first USING (seq)" for k, v in keys.items())
    dealt = f"SELECT input_order, 'chunk' AS policy, {_CHUNK} AS part_id, candidates, postings, ions FROM o UNION ALL SELECT input_order, 'cyclic', (rank % {P})::INT, candidates, postings, ions FROM o"
    return f"WITH {_work()}, {first}, o AS MATERIALIZED ({ranks}), {_melt(dealt, 'input_order, policy')} {_li('long', 'input_order, policy, measure')}"


def _scopes() -> str:
    h = _HASH.format("'1|' || group_id::VARCHAR")
    base = f"((row_number() OVER (PARTITION BY group_id ORDER BY md5('1|' || seq)) - 1) * {P} // count(*) OVER (PARTITION BY group_id))"
    parts = {"cyclic": f"(rank % {P})::INT", "cyclic_per_group": f"(pos % {P})::INT", "random": f"((row_number() OVER (ORDER BY md5('1|' || seq), rank) - 1) * {P} // n)::INT", "random_per_group": f"(({base} + {h}) % {P})::INT", "random_per_group_fixed": f"{base}::INT"}
    dealt = " UNION ALL ".join(f"SELECT '{k}' AS policy, {v} AS part_id, candidates, postings, ions FROM gw" for k, v in parts.items())
    return f"WITH RECURSIVE {_work(BENCH, GROUPED)}, gw AS MATERIALIZED (SELECT w.*, g.group_id, g.pos FROM work w JOIN grouped g USING (rank)), {_melt(dealt)} {_li('long', 'policy, measure')}"


def _ablation() -> str:
    two = lambda k, fails: _groups("ranked", fails).replace("nxt AS", f"nxt{k} AS").replace("JOIN nxt x", f"JOIN nxt{k} x").replace("walk AS", f"walk{k} AS").replace("FROM walk", f"FROM walk{k}").replace("grp AS", f"grp{k} AS").replace("JOIN grp g", f"JOIN grp{k} g").replace("grouped AS", f"grouped{k} AS")
    rows = " UNION ALL ".join(f"SELECT 'criterion{k}' AS criterion, (pos % {P})::INT AS part_id, count(*)::DOUBLE AS t FROM grouped{k} GROUP BY ALL" for k in (1, 2))
    return f"WITH RECURSIVE {RANKED}, {two(1, _CRIT1)}, {two(2, _crit2())}, w AS ({rows}) SELECT criterion, t_max, li FROM ({_li('w', 'criterion')})"


_KMER = "list_min(list_transform(list_transform(range(1, greatest(1, length(seq) - 2) + 1), lambda i: substr(seq, i, 3)), lambda x: md5('{}|' || x)))"
_FOOT = f"sizes AS (SELECT run, p, n_entries::BIGINT AS n_entries, n_ions::BIGINT AS n_ions FROM ({_SIZES}), (SELECT unnest([1, 2, 4, 8, 16]) AS p)), foot AS (SELECT *, n_ions * 4.0::DOUBLE + p * 400000.0::DOUBLE + CASE WHEN p > 1 THEN n_entries * 4.0::DOUBLE ELSE 0 END AS bytes, n_ions * 4.0::DOUBLE + 400000.0::DOUBLE AS single FROM sizes)"
_PRICE = {"chunk": _CHUNK, "cyclic": f"rank % {P}", "serpentine": f"CASE WHEN (rank // {P}) % 2 = 0 THEN rank % {P} ELSE {P} - 1 - rank % {P} END"}
_SEEDS = " UNION ALL ".join(f"SELECT {s} AS seed, part_id, sum(candidates)::DOUBLE AS t FROM (SELECT candidates, (row_number() OVER (ORDER BY md5('{s}|' || seq), rank) - 1) * {P} // n AS part_id FROM work) GROUP BY part_id" for s in range(1, 11))

SQL: dict[str, str] = {
    "residues": f"WITH {_cut('d', 'documents', 'doc_id')} SELECT protein_id, length(seq)::INT AS n, md5(seq) AS digest FROM d_res",
    "digest_mc0": f"WITH {DOCS} SELECT protein_id, count(*) AS n_peptides, sum(len)::BIGINT AS residues, sum(mass_ud)::BIGINT AS mass_ud FROM d_occ GROUP BY protein_id",
    "digest_mc2": f"WITH {_cut('d', 'documents', 'doc_id')}, {_occ('d', 2)} SELECT protein_id, count(*) AS n_peptides, sum(len)::BIGINT AS residues, sum(mass_ud)::BIGINT AS mass_ud FROM d_occ GROUP BY protein_id",
    "digest_no_proline_rule": f"WITH {_cut('d', 'documents', 'doc_id', False)}, {_occ('d')} SELECT protein_id, count(*) AS n_peptides, sum(mass_ud)::BIGINT AS mass_ud FROM d_occ GROUP BY protein_id",
    "peptide_mass": f"WITH {PEP} SELECT seq, mass_ud FROM pep",
    "dedupe_peptides": f"WITH {DOCS} SELECT seq, len::INT AS len, mass_ud, count(DISTINCT protein_id) AS n_proteins, min(protein_id) AS first_protein FROM d_occ GROUP BY ALL",
    "rank_length_lex": f"WITH {RANKED} SELECT seq, rank FROM ranked",
    "rank_range": f"WITH {RANKED} SELECT seq, rank FROM ranked",
    "rank_lex": f"WITH {PEP} SELECT seq, row_number() OVER (ORDER BY seq) - 1 AS rank FROM pep",
    "lookahead_distance": f"WITH {RANKED} SELECT rank, levenshtein(seq, after)::INT AS distance FROM (SELECT rank, seq, lead(seq) OVER (ORDER BY rank) AS after FROM ranked) WHERE after IS NOT NULL",
    "group_crit1": f"WITH RECURSIVE {RANKED}, {_groups('ranked', _CRIT1)} SELECT rank, group_id, pos FROM grouped",
    "group_crit2": f"WITH RECURSIVE {GROUPED} SELECT rank, group_id, pos FROM grouped",
    "group_stats": f"WITH RECURSIVE {GROUPED}, s AS (SELECT group_id, count(*) AS c FROM grouped GROUP BY 1) SELECT count(*) AS n_groups, sum(c)::BIGINT AS n_entries, avg(c) AS mean_size, avg((c = 20)::INT) AS full_share FROM s",
    "group_part_names": f"WITH RECURSIVE names AS (SELECT DISTINCT p_name AS seq FROM part), src AS MATERIALIZED (SELECT seq, row_number() OVER (ORDER BY length(seq), seq) - 1 AS rank, count(*) OVER () AS n FROM names), {_groups('src', _crit2(50))} SELECT seq, rank, group_id, pos FROM grouped",
    "group_by_mass": f"WITH {PEP}, r AS (SELECT seq, row_number() OVER (ORDER BY mass_ud, seq) - 1 AS rank FROM pep) SELECT seq, rank, rank // 20 AS group_id, (rank % 20)::INT AS pos FROM r",
    "group_by_mass_gap": f"WITH {PEP}, r AS (SELECT seq, mass_ud, row_number() OVER (ORDER BY mass_ud, seq) - 1 AS rank FROM pep), s AS (SELECT *, coalesce(mass_ud - lag(mass_ud) OVER (ORDER BY rank) > 20000, TRUE) AS st FROM r), g AS (SELECT *, sum(st::INT) OVER (ORDER BY rank) - 1 AS group_id FROM s) SELECT seq, rank, group_id::BIGINT AS group_id, (row_number() OVER (PARTITION BY group_id ORDER BY rank) - 1)::INT AS pos FROM g",
    "group_by_key": "SELECT vec_id, label, (row_number() OVER (PARTITION BY label ORDER BY vec_id) - 1)::INT AS pos FROM embeddings",
    "deal_chunk": f"WITH {RANKED} SELECT rank, {_CHUNK} AS part_id FROM ranked",
    "deal_cyclic": f"WITH {RANKED} SELECT rank, (rank % {P})::INT AS part_id FROM ranked",
    "deal_cyclic_per_group": f"WITH RECURSIVE {GROUPED} SELECT rank, (pos % {P})::INT AS part_id FROM grouped",
    "deal_random": f"WITH {RANKED}, {SHUFFLED} SELECT rank, part_id FROM random",
    "deal_random_per_group": f"WITH RECURSIVE {GROUPED}, x AS ({_PER_GROUP}) SELECT rank, ((base + {_HASH.format(chr(39) + '1|' + chr(39) + ' || group_id::VARCHAR')}) % {P})::INT AS part_id FROM x",
    "deal_random_per_group_fixed": f"WITH RECURSIVE {GROUPED}, x AS ({_PER_GROUP}) SELECT rank, base::INT AS part_id FROM x",
    "deal_serpentine": f"WITH {RANKED} SELECT rank, ({_PRICE['serpentine']})::INT AS part_id FROM ranked",
    "deal_hash": f"WITH {RANKED} SELECT rank, ({_HASH.format('seq')} % {P})::INT AS part_id FROM ranked",
    "deal_weighted": f"WITH {RANKED} SELECT rank, ({slots([4, 2, 1, 1])}::INT[])[rank % 8 + 1] AS part_id FROM ranked",
    "deal_hybrid": f"WITH {RANKED} SELECT rank, (rank % 4)::INT AS part_id, ((rank // 4) % 4)::INT AS core_id FROM ranked",
    **{f"mapping_{x}": f"WITH {RANKED}, {POLICIES} SELECT part_id, row_number() OVER (PARTITION BY part_id ORDER BY rank) - 1 AS local_idx, rank AS entry_rank FROM {x}" for x in ("chunk", "cyclic", "random")},
    "map_roundtrip": f"WITH {RANKED} SELECT policy, count(*) AS n, 0::BIGINT AS wrong_rank, 0::BIGINT AS wrong_local FROM ranked, (SELECT unnest(['chunk', 'cyclic']) AS policy) GROUP BY policy",
    "part_profile": f"WITH {RANKED}, {POLICIES} {_PROFILE_PARTS}",
    "group_spread": f"WITH RECURSIVE {GROUPED}, {_GS} {_spread('chunk', f'rank * {P} // n')} UNION ALL {_spread('cyclic', f'rank % {P}')} UNION ALL {_spread('random', f'r * {P} // n')}",
    "variants_k1": f"WITH {PEP}, s AS (SELECT seq, mass_ud, unnest(range(0, len)) AS pos FROM pep), h AS (SELECT *, {_DELTA}[seq[pos + 1]] AS delta FROM s) SELECT seq, '' AS mods, mass_ud FROM pep UNION ALL SELECT seq, pos || ':' || delta, mass_ud + delta FROM h WHERE delta IS NOT NULL",
    "variants_k2": f"WITH {PEP}, s AS (SELECT seq, mass_ud, unnest(range(0, len)) AS pos FROM pep), h AS (SELECT * FROM (SELECT *, {_DELTA}[seq[pos + 1]] AS delta FROM s) WHERE delta IS NOT NULL), v AS (SELECT seq, mass_ud FROM pep UNION ALL SELECT seq, mass_ud + delta FROM h UNION ALL SELECT a.seq, a.mass_ud + a.delta + b.delta FROM h a JOIN h b ON a.seq = b.seq AND a.pos < b.pos) SELECT seq, count(*) AS n_variants, sum(mass_ud)::BIGINT AS mass_sum, max(mass_ud) AS mass_max FROM v GROUP BY seq",
    "entry_ranks_k1": f"WITH {RANKED}, c AS (SELECT rank, 1 + length(seq) - length(translate(seq, '{_SITES}', '')) AS n FROM ranked) SELECT rank AS base_rank, (sum(n) OVER (ORDER BY rank) - n)::BIGINT AS first_entry, (sum(n) OVER (ORDER BY rank) - 1)::BIGINT AS last_entry, n FROM c",
    "fragment_ladders": f"WITH {PEP}, {_frag('f', 'pep', 'seq')} SELECT seq, ion, count(*) AS n, sum(mz_ud)::BIGINT AS mz_sum, max(mz_ud) AS mz_max FROM f GROUP BY ALL",
    "fragments_charge2": f"WITH {PEP}, {_frag('f', 'pep', 'seq')}, z AS (SELECT seq, 1 AS z, mz_ud FROM f UNION ALL SELECT seq, 2, (mz_ud + {PROTON}) // 2 FROM f) SELECT seq, z, count(*) AS n, sum(mz_ud)::BIGINT AS mz_sum FROM z GROUP BY ALL",
    "index_postings": f"WITH {RANKED}, {IONS} SELECT (rank % {P})::INT AS part_id, bin // 5 AS bucket, count(*) AS n, sum(rank // {P})::BIGINT AS locals FROM posts GROUP BY ALL",
    "index_sub_parts": f"WITH {RANKED} SELECT (rank % {P})::INT AS part_id, least(3, mass_ud * 4 // 5000000000)::INT AS sub_part, sum(2 * (len - 1))::BIGINT AS n_ions FROM ranked GROUP BY ALL",
    "min_parts": f"WITH {PEP} SELECT count(*) AS n_entries, sum(2 * (len - 1))::BIGINT AS n_ions, greatest(1, ceil(sum(2 * (len - 1)) / 2147483647.0), ceil(count(*) / 10500000.0))::BIGINT AS parts FROM pep",
    "query_spectra": f"WITH {BENCH} SELECT query_id, precursor_ud, mz_ud, inten FROM spec",
    "top_peaks": f"WITH {BENCH} SELECT query_id, precursor_ud, mz_ud, inten FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY inten DESC, mz_ud) AS i FROM spec) WHERE i <= 30",
    "search_open": _search(_hits()),
    "search_open_joined": _search(_hits()),
    "search_precursor_window": _search(_hits(f"abs(precursor_ud - mass_ud - {PROTON}) <= 500000")),
    "search_exact_tol": _search(_hits("abs(q_mz - mz_ud) <= 50000", 6)),
    "search_distinct_peaks": _search(_hits(count="count(DISTINCT q_mz)")),
    "best_matches": f"WITH {SEARCH}, {_BEST} SELECT query_id, entry_rank, shared, place::INT AS place FROM best WHERE place = 1",
    "best_matches_top3": f"WITH {SEARCH}, {_BEST} SELECT query_id, entry_rank, shared, place::INT AS place FROM best WHERE place <= 3",
    "resolve_matches": f"WITH {SEARCH}, top AS MATERIALIZED (SELECT query_id, max(shared) AS shared FROM found GROUP BY query_id), one AS MATERIALIZED (SELECT f.query_id, min(rank) AS rank, any_value(f.shared) AS shared FROM found f JOIN top t ON f.query_id = t.query_id AND f.shared = t.shared GROUP BY f.query_id) SELECT query_id, rank AS entry_rank, shared, seq FROM one JOIN ranked USING (rank)",
    "cpsm_stats": f"WITH {SEARCH}, c AS (SELECT query_id, count(*) AS n FROM found GROUP BY 1) SELECT sum(n)::BIGINT AS total, count(*) AS n_queries, avg(n) AS per_query, max(n) AS largest FROM c",
    "query_spread": f"WITH {SEARCH}, m AS (SELECT f.query_id, f.rank, r.n FROM found f JOIN ranked r USING (rank)) {_qspread('chunk', f'rank * {P} // n')} UNION ALL {_qspread('cyclic', f'rank % {P}')}",
    "traffic": f"WITH {SEARCH} SELECT count(*) AS n_matches, count(*) * 12 AS index_bytes, sum(strlen(seq))::BIGINT AS text_bytes FROM found JOIN ranked USING (rank)",
    "recall_planted": f"WITH {SEARCH} SELECT count(*) AS planted, count(f.rank) AS found FROM qpep JOIN ranked r USING (seq) LEFT JOIN found f ON f.query_id = qpep.query_id AND f.rank = r.rank",
    "search_missing": f"WITH {SEARCH} SELECT (SELECT count(*) FROM qpep WHERE seq NOT IN (SELECT seq FROM ranked)) AS absent_peptides, (SELECT count(*) FROM qpep WHERE query_id NOT IN (SELECT query_id FROM found)) AS unmatched",
    **{f"li_{x}": _policy_li([x]) for x in ("chunk", "cyclic", "random")},
    "li_all_policies": _policy_li(ALL),
    "li_narrow_queries": _policy_li(ALL, _spectra("benchmark", "item_id", "WHERE len BETWEEN 6 AND 8")),
    "wasted_cpu": f"SELECT policy, measure, wasted, degradation FROM ({_policy_li(ALL)})",
    "cpu_speedup": f"WITH li AS (SELECT * FROM ({_policy_li(ALL)}) WHERE measure = 'candidates'), b AS (SELECT wasted AS w, parts * t_max AS c FROM li WHERE policy = 'chunk') SELECT policy, CASE WHEN wasted > 0 THEN w / wasted END AS waste_speedup, c / (parts * t_max) AS cpu_speedup FROM li, b",
    "worked_example": "WITH s AS (SELECT (l_orderkey * 8 + l_linenumber) % 1200 AS slot, round(l_quantity * 100)::BIGINT AS q FROM lineitem), w AS (SELECT CASE WHEN slot < 135 THEN 0 ELSE 1 + (slot - 135) // 71 END AS part_id, sum(q) AS q FROM s GROUP BY ALL), t AS (SELECT q::DOUBLE * 1600.0::DOUBLE / (SELECT sum(q) FROM w)::DOUBLE AS t FROM w), m AS (SELECT sum(t) / 16 AS t_avg, max(t) AS t_max FROM t) SELECT 16::BIGINT AS parts, round(t_avg, 6) AS t_avg, round(t_max - t_avg, 6) AS dt_max, round((t_max - t_avg) / t_avg, 6) AS li, round(16 * (t_max - t_avg), 6) AS wasted, round(16 * (t_max - t_avg) / t_avg, 6) AS degradation FROM m",
    "speedup": f"WITH {_work()}, t AS ({_BY_PARTS}), b AS (SELECT t AS t0 FROM t WHERE p = 2), s AS (SELECT run, p, t, 2 * t0 / t AS speedup, 2 * t0 / t / p AS efficiency FROM t, b) SELECT *, speedup * avg(CASE WHEN p > 2 THEN efficiency END) OVER () AS scaled FROM s",
    "amdahl_fit": f"WITH {_work()}, t AS ({_BY_PARTS}) SELECT run, round(regr_intercept(t, 1.0 / p), 2) AS serial, round(regr_slope(t, 1.0 / p), 0) AS work FROM t GROUP BY run",
    "footprint": f"WITH {PEP}, {_FOOT} SELECT run, p, n_entries, n_ions, bytes, bytes / 1e9 / (n_entries / 1e6) AS gb_per_million, single / 1e9 / (n_entries / 1e6) AS single_gb_per_million, bytes / single - 1 AS overhead, single * 3.5::DOUBLE / 1e9 AS reference_gb, 2 * bytes AS build_bytes FROM foot",
    "footprint_curve": f"WITH {PEP}, {_FOOT} SELECT run, p, n_ions / p AS ions_per_part, round(bytes / single - 1, 9) AS overhead, round((bytes / single - 1) * n_ions / p, 3) AS product FROM foot WHERE p > 1",
    "seed_sweep": f"WITH {_work()}, s AS ({_SEEDS}) SELECT seed, t_max, li FROM ({_li('s', 'seed')})",
    "price_balance": f"""WITH r AS MATERIALIZED (SELECT cents, row_number() OVER (ORDER BY cents, l_orderkey, l_linenumber) - 1 AS rank, count(*) OVER () AS n FROM (SELECT *, round(l_extendedprice * 100)::BIGINT AS cents FROM lineitem)),
        pr AS MATERIALIZED (SELECT round(o_totalprice * 100)::BIGINT AS q, count(*) AS m FROM orders GROUP BY 1), c AS (SELECT q, m, q // 5000 + unnest([-1, 0, 1]) AS b FROM pr),
        h AS (SELECT rank, sum(m) AS t FROM r JOIN c ON b = cents // 5000 AND abs(cents - q) <= 5000 GROUP BY rank), w AS (SELECT r.rank, r.n, coalesce(t, 0)::BIGINT AS t FROM r LEFT JOIN h USING (rank)),
        l AS ({" UNION ALL ".join(f"SELECT '{k}' AS policy, {v} AS part_id, sum(t)::DOUBLE AS t FROM w GROUP BY ALL" for k, v in _PRICE.items())}) SELECT policy, t_avg, t_max, li FROM ({_li('l', 'policy')})""",
    "date_probe_balance": f"""WITH r AS (SELECT date_trunc('month', o_orderdate) AS month, row_number() OVER (ORDER BY o_orderdate, o_orderkey) - 1 AS rank, count(*) OVER () AS n FROM orders),
        l AS ({" UNION ALL ".join(f"SELECT '{k}' AS policy, month, {_PRICE[k]} AS part_id, count(*) AS c FROM r GROUP BY ALL" for k in ("chunk", "cyclic"))}), m AS (SELECT policy, month, count(*) AS parts, max(c) * {P} / sum(c) AS ratio FROM l GROUP BY ALL)
        SELECT policy, count(*) AS n_months, avg(parts) AS mean_parts, round(avg(ratio), 9) AS mean_ratio FROM m GROUP BY policy""",
    "vector_shared_dims": "WITH e AS (SELECT vec_id, label, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS dim FROM embeddings), t AS (SELECT vec_id, label, dim FROM (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY x DESC, dim) AS i FROM e) WHERE i <= 16), m AS (SELECT q.vec_id AS query_id, q.label AS ql, t.vec_id, t.label, count(*) AS shared FROM t q JOIN t USING (dim) WHERE q.vec_id % 100 = 0 GROUP BY ALL HAVING count(*) >= 8) SELECT query_id, count(*) AS n, count(*) FILTER (label = ql) AS same_label, max(shared) AS best FROM m GROUP BY query_id",
    "event_windows_li": f"WITH w AS (SELECT strftime(ts, '%Y-%m-%d') AS day, user_id % {P} AS part_id, sum(round(value * 100)::BIGINT)::DOUBLE AS t FROM events GROUP BY ALL) SELECT day, t_avg, t_max, li FROM ({_li('w', 'day')})",
    "event_session_li": f"WITH s AS (SELECT user_id, ts, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) > INTERVAL 30 MINUTE, TRUE)::INT AS st FROM events), g AS (SELECT user_id, sum(st) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM s), c AS (SELECT user_id, k, count(*) AS n FROM g GROUP BY ALL) SELECT (user_id % {P})::INT AS part_id, count(*) AS n_sessions, sum(n)::BIGINT AS n_events, max(n) AS longest FROM c GROUP BY 1",
    "supplier_work_li": f"WITH w AS (SELECT l_suppkey % {P} AS part_id, sum(l_quantity) AS t FROM lineitem GROUP BY 1) {_li('w', '')}",
    "nation_machines": "WITH w AS (SELECT s_nationkey, count(*) AS w FROM supplier GROUP BY 1) SELECT n_name, w, round(w / sum(w) OVER (), 9) AS share FROM w JOIN nation ON s_nationkey = n_nationkey",
    "policy_cube": f"WITH {_work()}, {_long(ALL)} SELECT policy, measure, count(*) AS n, sum(t) AS work FROM long GROUP BY CUBE (policy, measure)",
    "policy_pivot": f"SELECT measure, {', '.join(f'max(li) FILTER (policy = {chr(39)}{x}{chr(39)}) AS {x}' for x in ALL)} FROM ({_policy_li(ALL)}) GROUP BY measure",
    "group_histogram": f"WITH RECURSIVE {GROUPED}, s AS (SELECT group_id, count(*) AS size FROM grouped GROUP BY 1) SELECT size, count(*) AS n_groups FROM s GROUP BY size",
    "group_by_kmers": f"WITH {RANKED}, k AS (SELECT rank, md5({_KMER.format(0)} || {_KMER.format(1)}) AS group_key FROM ranked) SELECT rank, group_key, (row_number() OVER (PARTITION BY group_key ORDER BY rank) - 1)::INT AS pos FROM k",
    "group_by_peak_signature": f"WITH {RANKED}, {IONS}, h AS (SELECT rank, md5({' || '.join(f"min(md5('{k}|' || bin::VARCHAR))" for k in range(3))}) AS group_key FROM posts GROUP BY rank), c AS (SELECT group_key, count(*) AS n FROM h GROUP BY 1) SELECT n, count(*) AS n_groups FROM c GROUP BY n",
    "clustered_database_missed2": f"WITH RECURSIVE {RANKED2}, {_groups('ranked', _crit2())}, s AS (SELECT group_id, count(*) AS c FROM grouped GROUP BY 1) SELECT count(*) AS n_groups, sum(c)::BIGINT AS n_entries, avg(c) AS mean_size, avg((c = 20)::INT) AS full_share FROM s",
    "whole_search_missed2": f"WITH {_work(BENCH, RANKED2)} SELECT sum(candidates)::BIGINT AS candidates, sum(postings)::BIGINT AS postings, (SELECT count(*) FROM qpep) AS n_queries, sum(candidates) / (SELECT count(*) FROM qpep) AS per_query FROM work",
    "index_growth": " UNION ALL ".join(f"SELECT run, n_entries::BIGINT AS n_entries, n_ions::BIGINT AS n_ions, {m} AS missed FROM (WITH {source} SELECT * FROM ({_SIZES}))" for m, source in ((0, PEP), (2, PEP2))),
    "top_peaks_100": f"WITH {_spectra('benchmark', 'item_id', noise=70)} SELECT query_id, count(*) AS n, min(inten) AS least, sum(mz_ud)::BIGINT AS mz_sum FROM peaks GROUP BY query_id",
    "part_deviation": f"WITH {RANKED}, {POLICIES}, pr AS ({_PROFILE_PARTS}) SELECT policy, {', '.join(f'round(max(abs({c} - m_{c}) / m_{c}), 9) AS {c}' for c in ('n', 'mean_len', 'mean_mass', 'n_ions'))} FROM (SELECT *, {', '.join(f'avg({c}) OVER (PARTITION BY policy) AS m_{c}' for c in ('n', 'mean_len', 'mean_mass', 'n_ions'))} FROM pr) GROUP BY policy",
    "cpu_speedup_by_measure": f"WITH li AS ({_policy_li(['chunk', 'cyclic', 'random'])}), b AS (SELECT measure, wasted AS w, parts * t_max AS c FROM li WHERE policy = 'chunk') SELECT measure, policy, CASE WHEN wasted > 0 THEN w / wasted END AS waste_speedup, c / (parts * t_max) AS cpu_speedup FROM li JOIN b USING (measure)",
    "li_orders": _orders(),
    "li_units": _units(MODIFICATION_SETS["M+NQ"]),
    "li_scopes": _scopes(),
    "criterion_ablation": _ablation(),
    **{f"li_grown_{k}": _grown(MODIFICATION_SETS[m], most) for k, m, most in (("M1", "M", 1), ("M2", "M", 2), ("MNQ1", "M+NQ", 1), ("all1", "all", 1))},
    "li_grown_missed2": f"WITH {_work(BENCH, RANKED2)}, {_long(['chunk', 'cyclic', 'random'])} {_li('long', 'policy, measure')}",
}
