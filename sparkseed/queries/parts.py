"""Common parts of the registered queries: the workload's sets in Spark, and the same as SQL text for DuckDB."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.seeds import extract_seeds
from ..sources import tables

K = 51


def longs(df: DataFrame) -> DataFrame:
    """Whole numbers as longs, so that both engines name the same types."""
    return df.select(*[F.col(f.name).cast("long").alias(f.name) if isinstance(f.dataType, (T.IntegerType, T.ShortType, T.ByteType)) else F.col(f.name) for f in df.schema.fields])


def hash8(text: Column) -> Column:
    """32 bits of md5 as a number: sums of it stand for whole sets of rows."""
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def hash8_sql(text: str) -> str:
    return f"CAST('0x' || substr(md5({text}), 1, 8) AS BIGINT)"


def seeds_sql(source: str, k: int, ident: str = "target_id", pos: str = "pos") -> str:
    return (
        f"SELECT {ident}, c + i AS {pos}, substr(ch, i + 1, {k}) AS seed FROM (SELECT {ident}, c, substr(seq, c + 1, {255 + k}) AS ch, unnest(range(0, least(256, n - c))) AS i "
        f"FROM (SELECT {ident}, seq, length(seq) - {k - 1} AS n, unnest(range(0, length(seq) - {k - 1}, 256)) AS c FROM {source} WHERE length(seq) >= {k}))"
    )


DOCS = "docs AS (SELECT doc_id AS target_id, text AS seq FROM documents WHERE text <> '')"
BENCH = "queries AS (SELECT CAST(item_id AS VARCHAR) AS query_id, text AS seq FROM benchmark WHERE text <> '')"
TALK = "queries AS (SELECT conv_id || '-' || turn AS query_id, text AS seq FROM conversations WHERE text <> '')"


def _edited_sql() -> tuple[str, str]:
    seq = name = ""
    for digits, edit, at in tables.EDITS:
        tail = at if edit == "ins" else at + 1
        mid = "''" if edit == "del" else "'#'"
        hit = f"h IN ({', '.join(repr(d) for d in digits)})"
        seq += f" WHEN {hit} THEN substr(raw, 1, {at - 1}) || {mid} || substr(raw, {tail})"
        name += f" WHEN {hit} THEN '{edit}{at}'"
    return f"CASE{seq} ELSE raw END", f"CASE{name} ELSE 'clean' END"


_SEQ, _NAME = _edited_sql()
READS = f"""sources AS (SELECT CAST(doc_id AS VARCHAR) AS src, doc_id AS origin, text AS seq FROM documents UNION ALL SELECT 'c' || conv_id || '-' || turn, NULL, text FROM conversations),
raw_reads AS (SELECT src || ':' || s AS query_id, origin, s AS start, substr(seq, s + 1, {tables.READ}) AS raw FROM (SELECT src, origin, seq, unnest(range(0, length(seq) - {tables.READ - 1}, {tables.STRIDE})) AS s FROM sources WHERE length(seq) >= {tables.READ})),
queries AS (SELECT query_id, origin, start, (start // {tables.STRIDE}) % 5 AS lib, {_NAME} AS class, {_SEQ} AS seq FROM (SELECT *, substr(md5(query_id), 1, 1) AS h FROM raw_reads))"""

LIBREADS = f"""queries AS (SELECT target_id || ':' || s AS query_id, target_id AS origin, s AS start, (s // {tables.STRIDE}) % 5 AS lib,
  substr(seq, s + 1, list_extract([{', '.join(map(str, tables.LIBRARIES))}], CAST((s // {tables.STRIDE}) % 5 + 1 AS INTEGER))) AS seq
  FROM (SELECT target_id, seq, unnest(range(0, length(seq) - {max(tables.LIBRARIES) - 1}, {tables.STRIDE})) AS s FROM docs WHERE length(seq) >= {max(tables.LIBRARIES)}))"""

DNA = "translate(hex({0}), '0123456789ABCDEF', 'ACGTACGTACGTACGT')"
EVENTS = "docs AS (SELECT user_id AS target_id, string_agg(substr(event_type, 1, 1), '' ORDER BY ts, event_id) AS seq FROM events GROUP BY user_id)"
LINES = f"docs AS (SELECT l_suppkey AS target_id, string_agg(l_returnflag || l_linestatus, '' ORDER BY {', '.join(tables.LINE_ORDER)}) AS seq FROM lineitem GROUP BY l_suppkey)"
SIGNS = "docs AS (SELECT vec_id AS target_id, array_to_string(list_transform(embedding, lambda x: CASE WHEN x > 0 THEN '1' ELSE '0' END), '') AS seq FROM embeddings)"
PAGES = r"""regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g')"""
PAGE_TEXT = f"trim(regexp_replace({PAGES}, '[ \\t\\n\\r]+', ' ', 'g'), ' ')"


def windows_sql(length: int, stride: int) -> str:
    return f"queries AS (SELECT target_id || ':' || s AS query_id, substr(seq, s + 1, {length}) AS seq FROM (SELECT target_id, seq, unnest(range(0, length(seq) - {length - 1}, {stride})) AS s FROM docs WHERE length(seq) >= {length}))"


def index_sql(k: int, frag: int = 1024) -> str:
    """postings with n_occ and frag, and fragment flags."""
    return f"seeds AS ({seeds_sql('docs', k)}), postings AS (SELECT *, count(*) OVER (PARTITION BY seed) AS n_occ, pos // {frag} AS frag FROM seeds), flags AS (SELECT target_id, frag, max(n_occ) = 1 AS is_singleton FROM postings GROUP BY ALL)"


def hits_sql(k: int, queries: str = "queries") -> str:
    return f"qseeds AS ({seeds_sql(queries, k, 'query_id', 'q_pos')}), tseeds AS ({seeds_sql('docs', k)}), hits AS (SELECT query_id, target_id, q_pos, pos AS t_pos FROM qseeds JOIN tseeds USING (seed))"


def exact_sql(k: int, frag: int = 1024) -> str:
    """exact: queries that the first seed resolves, by whole comparison of unique flagged stretches."""
    return f"""{index_sql(k, frag)}, exact AS (SELECT q.query_id, p.target_id, p.pos AS t_start, length(q.seq) AS n FROM queries q JOIN postings p ON p.n_occ = 1 AND p.seed = substr(q.seq, 1, {k}) AND length(q.seq) >= {k}
JOIN flags f ON f.target_id = p.target_id AND f.frag = p.frag AND f.is_singleton JOIN docs d ON d.target_id = p.target_id
WHERE p.pos + length(q.seq) <= (p.frag + 1) * {frag} + {k - 1} AND substr(d.seq, p.pos + 1, length(q.seq)) = q.seq)"""


SCORED = """diags AS (SELECT query_id, target_id, t_pos - q_pos AS diag, count(*) AS n FROM hits GROUP BY ALL),
beside AS (SELECT g.*, q.seq AS q_seq, d.seq AS t_seq, greatest(-diag, 0) AS b, least(length(q.seq), length(d.seq) - diag) AS e FROM diags g JOIN queries q USING (query_id) JOIN docs d USING (target_id)),
gains AS (SELECT query_id, target_id, n, list_transform(range(1, e - b + 1), lambda i: {'c': CASE WHEN qs[i] = ts[i] THEN 2 ELSE -2 END, 'b': 0}) AS g
  FROM (SELECT query_id, target_id, n, b, e, string_split(substr(q_seq, b + 1, e - b), '') AS qs, string_split(substr(t_seq, b + diag + 1, e - b), '') AS ts FROM beside)),
scored AS (SELECT query_id, target_id, CAST(max(list_reduce(list_prepend({'c': 0, 'b': 0}, g), lambda a, x: {'c': greatest(0, a.c + x.c), 'b': greatest(a.b, a.c + x.c)}).b) AS BIGINT) AS score, CAST(sum(n) AS BIGINT) AS n_seed_hits FROM gains GROUP BY query_id, target_id)"""


#: Best stretch without gaps of every seeded diagonal, with its places: first end, latest start. Equal pairs of texts are summed once.
LEVEL = """diags AS (SELECT query_id, target_id, t_pos - q_pos AS diag, count(*) AS n FROM hits GROUP BY ALL),
beside AS (SELECT g.*, greatest(-diag, 0) AS b, substr(q.seq, greatest(-diag, 0) + 1, least(length(q.seq), length(d.seq) - diag) - greatest(-diag, 0)) AS qt, substr(d.seq, greatest(diag, 0) + 1, least(length(q.seq), length(d.seq) - diag) - greatest(-diag, 0)) AS tt FROM diags g JOIN queries q USING (query_id) JOIN docs d USING (target_id)),
gains AS (SELECT qt, tt, list_transform(range(1, length(qt) + 1), lambda i: {'c': CASE WHEN qs[i] = ts[i] THEN 2 ELSE -2 END, 's': i - 1, 'b': 0, 'f': 0, 't': i}) AS g FROM (SELECT DISTINCT qt, tt, string_split(qt, '') AS qs, string_split(tt, '') AS ts FROM beside)),
runs AS (SELECT qt, tt, list_reduce(list_prepend({'c': 0, 's': 0, 'b': 0, 'f': 0, 't': 0}, g), lambda a, x: {'c': greatest(a.c, 0) + x.c, 's': CASE WHEN a.c > 0 THEN a.s ELSE x.s END, 'b': greatest(a.b, greatest(a.c, 0) + x.c),
  'f': CASE WHEN greatest(a.c, 0) + x.c > a.b THEN CASE WHEN a.c > 0 THEN a.s ELSE x.s END ELSE a.f END, 't': CASE WHEN greatest(a.c, 0) + x.c > a.b THEN x.t ELSE a.t END}) AS r FROM gains),
level AS MATERIALIZED (SELECT query_id, target_id, diag, n, CAST(r.b AS BIGINT) AS score, CAST(b + r.f AS BIGINT) AS q_start, CAST(b + r.t AS BIGINT) AS q_end, CAST(b + diag + r.f AS BIGINT) AS t_start, CAST(b + diag + r.t AS BIGINT) AS t_end FROM beside JOIN runs USING (qt, tt)),
best AS (SELECT * FROM level QUALIFY row_number() OVER (PARTITION BY query_id, target_id ORDER BY score DESC, t_end, q_end) = 1),
n_hits AS (SELECT query_id, target_id, CAST(sum(n) AS BIGINT) AS n_seed_hits FROM level GROUP BY ALL)"""

#: Diagonals that an alignment with gaps can reach and still beat the best stretch; or all of them.
_REACH = """spare AS (SELECT query_id, target_id, greatest(2 * length(q.seq) - 3 - score, 0) AS g, length(q.seq) AS qn FROM best JOIN queries q USING (query_id)),
cuts AS (SELECT l.query_id, l.target_id, l.diag, s.g, s.qn, CASE WHEN l.diag - lag(l.diag) OVER (PARTITION BY l.query_id, l.target_id ORDER BY l.diag) <= 2 * s.g + 1 THEN 0 ELSE 1 END AS new FROM level l JOIN spare s ON s.query_id = l.query_id AND s.target_id = l.target_id WHERE s.g > 0),
parted AS (SELECT *, sum(new) OVER (PARTITION BY query_id, target_id ORDER BY diag) AS k FROM cuts),
bands AS (SELECT query_id, target_id, any_value(qn) AS qn, greatest(min(diag) - any_value(g), 1 - any_value(qn)) AS lo, max(diag) + any_value(g) AS top FROM parted GROUP BY query_id, target_id, k)"""
_ALL = "bands AS (SELECT query_id, target_id, length(q.seq) AS qn, 1 - length(q.seq) AS lo, length(d.seq) AS top FROM (SELECT DISTINCT query_id, target_id FROM hits) JOIN queries q USING (query_id) JOIN docs d USING (target_id) WHERE NOT contains(d.seq, q.seq))"

#: The recurrence over the cells of a band, two steps a query symbol so that the cells beside and above are those of the step before. A cell is score << 40 | start in the target << 16 | start in the query.
_CELLS = """cells AS (SELECT b.query_id, b.target_id, qn, lo, least(top, length(d.seq) - 1) - lo + 1 AS w, q.seq AS qt,
  repeat(chr(1), CAST(greatest(-lo, 0) AS INTEGER)) || substr(d.seq, greatest(lo, 0) + 1, qn + top - greatest(lo, 0)) || repeat(chr(1), CAST(greatest(qn + top - length(d.seq), 0) AS INTEGER)) AS tt FROM bands b JOIN queries q USING (query_id) JOIN docs d USING (target_id)),
problems AS (SELECT DISTINCT qt, tt, qn, w, string_split(qt, '') AS qs, string_split(tt, '') AS ts FROM cells),
filled AS (SELECT qt, tt, w, list_reduce(list_prepend(list_transform(range(0, w), lambda c: {'h': -(1::BIGINT << 60), 'e': -(1::BIGINT << 60), 'f': -(1::BIGINT << 60), 'b': 0::BIGINT, 'i': 0::BIGINT}),
   list_transform(range(0, 2 * qn + w), lambda s: [{'h': s, 'e': 0::BIGINT, 'f': 0::BIGINT, 'b': 0::BIGINT, 'i': 0::BIGINT}])), lambda a, x:
   list_transform(range(0, w), lambda c: CASE WHEN (x[1].h - c) % 2 <> 0 OR x[1].h < c OR (x[1].h - c) // 2 >= qn THEN a[c + 1] ELSE
     list_transform([{'i': (x[1].h - c) // 2, 'd': greatest(a[c + 1].h, ((((x[1].h - c) // 2) + c) << 16) | ((x[1].h - c) // 2)) + CASE WHEN ts[(x[1].h - c) // 2 + c + 1] = chr(1) THEN -(1::BIGINT << 60) WHEN ts[(x[1].h - c) // 2 + c + 1] = qs[(x[1].h - c) // 2 + 1] THEN 2 * (1::BIGINT << 40) ELSE -2 * (1::BIGINT << 40) END,
       'e': coalesce(CASE WHEN c > 0 THEN greatest(a[c].e - (1::BIGINT << 40), a[c].h - 3 * (1::BIGINT << 40)) END, -(1::BIGINT << 60)), 'f': coalesce(greatest(a[c + 2].f - (1::BIGINT << 40), a[c + 2].h - 3 * (1::BIGINT << 40)), -(1::BIGINT << 60))}],
       lambda y: {'h': greatest(y.d, y.e, y.f, -(1::BIGINT << 60)), 'e': y.e, 'f': y.f, 'b': CASE WHEN (greatest(y.d, y.e, y.f) >> 40) > (a[c + 1].b >> 40) THEN greatest(y.d, y.e, y.f) ELSE a[c + 1].b END, 'i': CASE WHEN (greatest(y.d, y.e, y.f) >> 40) > (a[c + 1].b >> 40) THEN y.i + 1 ELSE a[c + 1].i END})[1] END)) AS cs FROM problems),
ends AS (SELECT qt, tt, w, x, c FROM (SELECT qt, tt, w, unnest(cs) AS x, generate_subscripts(cs, 1) - 1 AS c FROM filled) WHERE x.b > 0 QUALIFY row_number() OVER (PARTITION BY qt, tt, w ORDER BY x.b >> 40 DESC, x.i + c, x.i) = 1),
gapped AS (SELECT query_id, target_id, x.b >> 40 AS score, x.b & 65535 AS q_start, x.i AS q_end, lo + ((x.b >> 16) & 16777215) AS t_start, lo + x.i + c AS t_end FROM cells JOIN ends USING (qt, tt, w) QUALIFY row_number() OVER (PARTITION BY query_id, target_id ORDER BY x.b >> 40 DESC, lo + x.i + c, x.i) = 1)"""

PLACES = ("score", "q_start", "q_end", "t_start", "t_end")

#: found: the best alignment of every pair of hits, as the aligner finds it: in reach of a seed, with gaps.
BANDED = f"{LEVEL}, {_REACH}, {_CELLS}, found AS (SELECT b.query_id, b.target_id, {', '.join(f'CASE WHEN f.score > b.score THEN f.{c} ELSE b.{c} END AS {c}' for c in PLACES)}, n_seed_hits FROM best b JOIN n_hits h ON h.query_id = b.query_id AND h.target_id = b.target_id LEFT JOIN gapped f ON f.query_id = b.query_id AND f.target_id = b.target_id)"
#: The same without gaps.
LEVELLED = f"{LEVEL}, found AS (SELECT b.query_id, b.target_id, {', '.join(f'b.{c}' for c in PLACES)}, n_seed_hits FROM best b JOIN n_hits h ON h.query_id = b.query_id AND h.target_id = b.target_id)"
#: The same over the whole target, beside seeds or not.
WHOLE = f"""{_ALL}, {_CELLS}, inside AS (SELECT query_id, target_id, instr(d.seq, q.seq) - 1 AS place, length(q.seq) AS n FROM (SELECT DISTINCT query_id, target_id FROM hits) JOIN queries q USING (query_id) JOIN docs d USING (target_id) WHERE contains(d.seq, q.seq)),
found AS (SELECT query_id, target_id, {', '.join(PLACES)} FROM gapped UNION ALL SELECT query_id, target_id, 2 * n, 0, n, place, place + n FROM inside)"""


def align_sql(sets: str, k: int, exact: bool | str = True, found: str = BANDED, hits: str | None = None) -> str:
    """Alignments of ``queries`` with ``docs``; ``exact``: SQL of the resolved queries, True for those by fragments."""
    exact = exact_sql(k) if exact is True else exact
    flag = "x.query_id IS NOT NULL" if exact else "false"
    join = "LEFT JOIN exact x ON x.query_id = s.query_id" if exact else ""
    return f"WITH {sets}, {hits or hits_sql(k)}, {found}{', ' + exact if exact else ''} SELECT s.query_id, s.target_id, {', '.join(f's.{c}' for c in PLACES)}, {flag} AS is_exact, s.n_seed_hits FROM found s {join}"


def runs_sql(k: int) -> str:
    """exact: queries that their first seed resolves, inside a run of unique seeds."""
    return f"""rseeds AS ({seeds_sql('docs', k)}), rpost AS (SELECT *, count(*) OVER (PARTITION BY seed) AS n_occ FROM rseeds), rgrp AS (SELECT *, sum(CASE WHEN n_occ > 1 THEN 1 ELSE 0 END) OVER (PARTITION BY target_id ORDER BY pos) AS g FROM rpost),
rend AS (SELECT *, max(pos) OVER (PARTITION BY target_id, g) AS run_end FROM rgrp), exact AS (SELECT q.query_id, e.target_id, e.pos AS t_start FROM queries q JOIN rend e ON e.n_occ = 1 AND e.seed = substr(q.seq, 1, {k}) AND length(q.seq) >= {k} JOIN docs d ON d.target_id = e.target_id
WHERE e.run_end >= e.pos + length(q.seq) - {k} AND substr(d.seq, e.pos + 1, length(q.seq)) = q.seq)"""


def seeds_of(df: DataFrame, k: int = K, ident: str = "target_id", pos: str = "pos") -> DataFrame:
    return extract_seeds(df, k, ident, pos=pos)
