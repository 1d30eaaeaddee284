"""SQL that computes the same results on the raw tables with DuckDB: byte rows, fingerprints from look-up lists,
candidates, and cuts by a recursive query."""

from __future__ import annotations

from chunkspark.functions.fingerprint import byte_tables
from chunkspark.params import ChunkParams

HOST = "regexp_extract(url, '^[^:]+://([^/?#]+)', 1)"

CORPORA = {
    "doc": "SELECT 'doc:' || doc_id AS file_id, source AS server, lang AS file_type, source || '/' || lang || '/' || doc_id AS path, encode(text) AS b FROM documents",
    "page": f"SELECT 'page:' || page_id AS file_id, {HOST} AS server, 'html' AS file_type, url AS path, encode(html) AS b FROM pages",
    "chat": "SELECT 'chat:' || conv_id AS file_id, 'chat' AS server, 'chat' AS file_type, 'chat/' || conv_id AS path, encode(string_agg(coalesce(role, '') || ': ' || coalesce(text, '') || chr(10), '' ORDER BY turn)) AS b FROM conversations GROUP BY conv_id",
    "bench": "SELECT 'bench:' || item_id AS file_id, 'bench' AS server, 'bench' AS file_type, 'bench/' || item_id AS path, encode(text) AS b FROM benchmark",
    "archive": "SELECT 'arc:' || source AS file_id, source AS server, 'archive' AS file_type, 'archive/' || source AS path, encode(string_agg(text, '' ORDER BY doc_id)) AS b FROM documents GROUP BY source",
    "rows": "SELECT 'rows:' || m AS file_id, 'rows' AS server, 'csv' AS file_type, 'rows/' || m AS path, encode(string_agg(line, chr(10) ORDER BY l_orderkey, l_linenumber, line)) AS b FROM (SELECT strftime(l_shipdate, '%Y-%m') AS m, l_orderkey, l_linenumber, concat_ws(',', l_orderkey, l_linenumber, l_partkey, l_suppkey, trunc(l_quantity)::INT) AS line FROM lineitem) GROUP BY m",
}


def files(*names: str, name: str = "files") -> str:
    """CTE of T1 rows with their size n."""
    every = " UNION ALL ".join(CORPORA[n] for n in names)
    return f"{name} AS MATERIALIZED (SELECT *, octet_length(b) AS n FROM ({every}))"


def candidates(p: ChunkParams, name: str = "cands", src: str = "files") -> str:
    """CTEs of (file_id, p, level)."""
    tables = byte_tables(p.window, p.degree)
    look = "0"
    for j, t in enumerate(tables):
        v = "v" if j == 0 else f"lag(v, {j}) OVER w"
        look = f"xor({look}, [{','.join(map(str, t))}][{v} + 1])"
    relaxed = [p.backup] if p.backup is not None else list(range(1, p.levels + 1))
    pattern = p.pattern & 0x7FFFFFFF
    masks = [(1 << p.bits - i) - 1 for i in (0, *relaxed)]
    cases = " ".join(f"WHEN xor(h & {m}, {pattern & m}) = 0 THEN {i}" for i, m in enumerate(masks))
    return (
        f"{name}_v AS (SELECT file_id, p, ('0x' || x)::INT AS v FROM (SELECT file_id, unnest(regexp_extract_all(hex(b), '..')) AS x, unnest(range(1, n + 1)) AS p FROM {src})), "
        f"{name}_h AS (SELECT file_id, p, {look} AS h FROM {name}_v WINDOW w AS (PARTITION BY file_id ORDER BY p)), "
        f"{name} AS MATERIALIZED (SELECT * FROM (SELECT file_id, p, CASE {cases} END AS level FROM {name}_h WHERE p >= {p.window}) WHERE level IS NOT NULL)"
    )


def walk(p: ChunkParams, name: str, cands: str = "cands", src: str = "files") -> str:
    """CTE of chunks (file_id, server, file_type, seq, off, len, hash, cut_kind) for one set of parameters. Candidates
    of more levels than p relaxes may be given."""
    k = 1 if p.backup is not None else p.levels
    room = f"AND c.p - w.e <= {p.smax}" if p.smax is not None else ""
    packed = "c.p + (CASE " + " ".join(f"WHEN c.level = {i} THEN {k + 1 - i}" for i in range(1, k + 1)) + " END)::BIGINT * 1099511627776" if k else "NULL::BIGINT"
    if p.smax is None:
        cut, kind = "coalesce(f, n)", "CASE WHEN f IS NULL THEN 'eof' ELSE 'full' END"
    else:
        cut = f"CASE WHEN f IS NOT NULL THEN f WHEN n - e <= {p.smax} THEN n WHEN r IS NOT NULL THEN r % 1099511627776 ELSE e + {p.smax} END"
        kind = f"CASE WHEN f IS NOT NULL THEN 'full' WHEN n - e <= {p.smax} THEN 'eof' WHEN r IS NOT NULL THEN 'reg' || ({k + 1} - r // 1099511627776) ELSE 'forced' END"
    return (
        f"{name}_w AS (SELECT file_id, n, 0::BIGINT AS s, 0::BIGINT AS e, '' AS kind, -1 AS seq FROM {src} WHERE n > 0 UNION ALL "
        f"SELECT file_id, n, e, CASE WHEN n - e <= {p.smin} THEN n ELSE {cut} END, CASE WHEN n - e <= {p.smin} THEN 'eof' ELSE {kind} END, seq + 1 FROM ("
        f"SELECT w.*, x.f, x.r FROM {name}_w w LEFT JOIN LATERAL (SELECT min(CASE WHEN c.level = 0 THEN c.p END) AS f, max({packed}) AS r FROM {cands} c "
        f"WHERE c.file_id = w.file_id AND c.p - w.e >= {max(p.smin, 1)} {room}) x ON true WHERE w.e < w.n)), "
        f"{name} AS MATERIALIZED (SELECT w.file_id, f.server, f.file_type, w.seq, w.s AS off, (w.e - w.s)::INT AS len, sha256(f.b[w.s + 1 : w.e]) AS hash, w.kind AS cut_kind FROM {name}_w w JOIN {src} f ON f.file_id = w.file_id WHERE w.seq >= 0)"
    )


def fixed(size: int, name: str = "chunks", src: str = "files") -> str:
    return (
        f"{name} AS (SELECT file_id, server, file_type, (cut // {size})::INT AS seq, cut AS off, least({size}, n - cut)::INT AS len, sha256(b[cut + 1 : cut + {size}]) AS hash, "
        f"CASE WHEN n - cut > {size} THEN 'fixed' ELSE 'eof' END AS cut_kind FROM (SELECT *, unnest(range(0, n, {size})) AS cut FROM {src}))"
    )


def whole(name: str = "chunks", src: str = "files") -> str:
    return f"{name} AS (SELECT file_id, server, file_type, 0 AS seq, 0::BIGINT AS off, n AS len, sha256(b) AS hash, 'eof' AS cut_kind FROM {src} WHERE n > 0)"


def chunks(p: ChunkParams, *names: str) -> str:
    """CTEs up to `chunks` for content-defined chunking of corpora."""
    return f"{files(*names)}, {candidates(p)}, {walk(p, 'chunks')}"


def savings(src: str, *by: str) -> str:
    """Body of a query for dedup.savings."""
    keys = "".join(f"{b}, " for b in by)
    group = f"GROUP BY {', '.join(by)}" if by else ""
    inner = ", ".join([*by, "hash"])
    return (
        f"SELECT {keys}coalesce(sum(len * copies), 0)::BIGINT AS total_bytes, coalesce(sum(len), 0)::BIGINT AS unique_bytes, coalesce(sum(copies), 0)::BIGINT AS n_chunks, count(*) AS n_unique, "
        f"round(1 - sum(len) / sum(len * copies), 6) AS savings FROM (SELECT {inner}, min(len) AS len, count(*) AS copies FROM {src} GROUP BY {inner}) {group}"
    )


def query(body: str, *ctes: str) -> str:
    return f"WITH RECURSIVE {', '.join(ctes)} {body}" if ctes else body
