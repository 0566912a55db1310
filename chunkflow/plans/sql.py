"""DuckDB forms of streams, chunks and the chunkers, from which the oracles are put together."""

from __future__ import annotations

from ..rollhash.tables import crc_enter, crc_zeros
from ..sources.streams import SETS
from ..spec import SMALL, SMALL_SEGMENTS, ChunkSpec

FIXED = 256

STREAMS = """
d AS (SELECT doc_id::VARCHAR AS stream_id, lang, source, coalesce(text, '') AS t, encode(coalesce(text, '')) AS b, strlen(coalesce(text, ''))::BIGINT AS n FROM documents)"""

FIXED_CHUNKS = f"""{STREAMS},
c AS (SELECT stream_id, lang, source, i::INT AS chunk_no, i * {FIXED} AS start, least(i * {FIXED} + {FIXED}, n) AS stop, least({FIXED}, n - i * {FIXED}) AS len,
        sha1(b[i * {FIXED} + 1 : least(i * {FIXED} + {FIXED}, n)]) AS fp
      FROM d, unnest(range(0, ((n + {FIXED - 1}) // {FIXED})::BIGINT)) AS r(i))"""


def candidates(spec: ChunkSpec, by_segment: int | None = None, source: str = STREAMS) -> str:
    """Matching window ends: a window's CRC is the XOR of what each of its bytes contributes at its place, so low bits suffice for a power-of-two test.

    The window is sliced from the blob and read as two 64-bit numbers. ``by_segment``: windows lie inside one segment."""
    if spec.window != 16:
        raise ValueError("the oracle reads windows of 16 bytes")
    parts = []
    for k in range(16):  # contribution of the byte that k more bytes follow
        t = [int(x) & (spec.avg - 1) for x in crc_zeros(crc_enter(), k)]
        parts.append(f"{t}[(({'lo' if k < 8 else 'hi'} >> {8 * (k % 8)}) & 255)::INT + 1]")
    hashes = parts[0]
    for one in parts[1:]:
        hashes = f"xor({hashes}, {one})"
    inside = f" WHERE i // {by_segment} = (i - 15) // {by_segment}" if by_segment else ""
    return f"""{source},
v AS (SELECT stream_id, i + 1 AS pos, hex(b[i - 14 : i + 1]) AS x FROM d, unnest(range(15, n)) AS r(i){inside}),
halves AS (SELECT stream_id, pos, ('0x' || x[1:16])::UBIGINT AS hi, ('0x' || x[17:32])::UBIGINT AS lo FROM v),
cand AS (SELECT stream_id, pos FROM halves WHERE {hashes} = {spec.goal})"""


def cuts(spec: ChunkSpec, by_segment: int | None = None, alone: bool = False, source: str = STREAMS) -> str:
    """Chunks (k: stream_id, start, stop, len, cut_kind) by the sequential rule. ``alone``: each segment is chunked as a stream of its own."""
    size = by_segment or 0
    unit = f"(SELECT stream_id, s * {size} AS base, least({size}, n - s * {size}) AS m, n FROM d, unnest(range(0, (n + {size - 1}) // {size})) AS r(s))" if alone else "(SELECT stream_id, 0::BIGINT AS base, n AS m, n FROM d WHERE n > 0)"
    cand = f"(SELECT stream_id, (pos - 1) // {size} * {size} AS base, (pos - 1) % {size} + 1 AS pos FROM cand)" if alone else "(SELECT stream_id, 0::BIGINT AS base, pos FROM cand)"
    return f"""{candidates(spec, by_segment, source)},
lists AS (SELECT u.stream_id, u.base, u.m, u.n, coalesce(l.got, []) AS cs FROM {unit} u
          LEFT JOIN (SELECT stream_id, base, list(pos ORDER BY pos) AS got FROM {cand} GROUP BY ALL) l USING (stream_id, base)),
walk AS (SELECT stream_id, base, m, n, cs, 0::BIGINT AS a, 0::BIGINT AS z FROM lists
         UNION ALL
         SELECT stream_id, base, m, n, cs, z, coalesce(list_filter(cs, lambda x: x >= z + {spec.min} AND x <= least(z + {spec.max}, m))[1], least(z + {spec.max}, m)) FROM walk WHERE z < m),
k AS (SELECT stream_id, base + a AS start, base + z AS stop, z - a AS len,
             CASE WHEN z - a >= {spec.min} AND list_contains(cs, z) THEN 'hash' WHEN z - a = {spec.max} THEN 'max' WHEN base + z = n THEN 'eof' ELSE 'segment' END AS cut_kind
      FROM walk WHERE z > 0)"""


CHUNK_ROWS = "SELECT stream_id, (row_number() OVER (PARTITION BY stream_id ORDER BY stop) - 1)::INT AS chunk_no, start, stop AS \"end\", len, cut_kind FROM k"


def two_stage(tail: str, spec: ChunkSpec = SMALL) -> str:
    return f"WITH RECURSIVE {cuts(spec)}\n{tail}"


def segment_alone(tail: str) -> str:
    return f"WITH RECURSIVE {cuts(SMALL, SMALL_SEGMENTS.bytes, alone=True)}\n{tail}"


def edge_blind(tail: str) -> str:
    return f"WITH RECURSIVE {cuts(SMALL, SMALL_SEGMENTS.bytes)}\n{tail}"


def fixed(tail: str) -> str:
    return f"WITH {FIXED_CHUNKS}\n{tail}"


def streams(tail: str) -> str:
    return f"WITH {STREAMS}\n{tail}"


def _duck(text: str) -> str:
    return text.replace("as string", "as varchar").replace("datediff(o_orderdate, date '1970-01-01')", "date_diff('day', date '1970-01-01', o_orderdate)")


def version_rows(name: str) -> str:
    """g: (version, stream) of a version set, each generation's text as one value."""
    s = SETS[name]
    return f"""
rows AS (SELECT ({s.key})::BIGINT AS k, {_duck(s.text)} AS t FROM {s.table}),
slots AS (SELECT k, t, ((k * 2654435761) >> 7) % {s.slots} AS s FROM rows WHERE k IS NOT NULL AND t IS NOT NULL),
every AS (SELECT v::INT AS version, k, t, s, s < {s.versions} AND s <= v AS hit FROM slots, range({s.versions}) AS r(v)),
e AS (SELECT version, k, t, CASE WHEN NOT hit THEN t WHEN k % 3 = 1 THEN t || '#' || s ELSE substring(t, length(t) // 2 + 1) END AS e FROM every WHERE NOT (hit AND k % 3 = 0)),
g AS (SELECT version, string_agg(e, chr(10) ORDER BY k, t) AS body FROM e GROUP BY version)"""


def generation_streams(name: str) -> str:
    """d: the generations of a version set as streams."""
    return f"{version_rows(name)},\nd AS (SELECT version::VARCHAR AS stream_id, version, encode(body) AS b, strlen(body)::BIGINT AS n FROM g)"


def sweep_chunks(name: str, configs: list[tuple[str, ChunkSpec, int]]) -> str:
    """c: (dataset, version, config, method, start, fp, len) of both chunkers under every configuration."""
    parts = []
    for label, spec, segment in configs:
        for method, rule in (("two_stage", cuts(spec, source=generation_streams(name))), ("segment_parallel", cuts(spec, segment, True, generation_streams(name)))):
            parts.append(f"SELECT * FROM (WITH RECURSIVE {rule}\nSELECT '{name}' AS dataset, version, '{label}' AS config, '{method}' AS method, start, sha1(b[start + 1 : stop]) AS fp, len FROM k JOIN d USING (stream_id))")
    return "c AS MATERIALIZED (" + "\nUNION ALL ".join(parts) + ")"


def sweep_loss(name: str, configs: list[tuple[str, ChunkSpec, int]], tail: str = "SELECT dataset, config, ratio, base_ratio, reduction_pct FROM loss") -> str:
    return f"""WITH {sweep_chunks(name, configs)},
u AS (SELECT dataset, config, method, fp, max(len) AS len, count(*) AS refs FROM c GROUP BY ALL),
ratios AS (SELECT dataset, config, method, round(sum(len * refs)::DOUBLE / sum(len), 6) AS ratio FROM u GROUP BY ALL),
loss AS (SELECT a.dataset, a.config, a.ratio, b.ratio AS base_ratio, round(100 * (1 - a.ratio / b.ratio), 4) AS reduction_pct
         FROM ratios a JOIN ratios b USING (dataset, config) WHERE a.method = 'segment_parallel' AND b.method = 'two_stage')
{tail}"""
