"""DuckDB SQL for the catalogue, written from the definitions and not from the plans.

The texts share leading blocks: the desktop workload, its lines as chunks, the segments.
"""

from __future__ import annotations

import re

from segdedup.spec import CutSpec

DICE = "CAST('0x' || left(md5({}), 8) AS BIGINT)"

#: files(stream_seq, machine, day, kind, file_no, payload) of two weeks of desktops.
DESKTOPS = f"""
docs AS MATERIALIZED (SELECT doc_id, source, coalesce(text, '') AS text FROM documents),
items AS (SELECT row_number() OVER (ORDER BY item_id) - 1 AS item, text AS passage FROM benchmark),
edits AS MATERIALIZED (
  SELECT d.doc_id, d.source, g.day, {DICE.format("d.doc_id || ':op:' || g.day")} % 4 AS op,
    {DICE.format("d.doc_id || ':pos:' || g.day")} AS place, i.passage
  FROM docs d CROSS JOIN (SELECT unnest(range(1, 11)) AS day) g
  JOIN items i ON i.item = {DICE.format("d.doc_id || ':src:' || g.day")} % (SELECT count(*) FROM benchmark)
  WHERE {DICE.format("d.source || ':on:' || g.day")} % 10 < 9 AND {DICE.format("d.doc_id || ':chg:' || g.day")} % 1000 < 150
),
content AS (
  SELECT doc_id, source, CAST(0 AS BIGINT) AS day, text AS t FROM docs
  UNION ALL
  SELECT c.doc_id, c.source, c.day + 1, CASE
      WHEN e.op IS NULL THEN c.t
      WHEN e.op = 0 THEN c.t || e.passage
      WHEN e.op = 1 THEN e.passage || c.t
      WHEN e.op = 2 THEN left(c.t, e.place % (length(c.t) + 1)) || e.passage || substr(c.t, e.place % (length(c.t) + 1) + 1)
      ELSE left(c.t, e.place % (length(c.t) + 1)) || e.passage || substr(c.t, e.place % (length(c.t) + 1) + length(e.passage) + 1)
    END
  FROM content c LEFT JOIN edits e ON e.doc_id = c.doc_id AND e.day = c.day + 1
  WHERE c.day < 10
),
daily AS (SELECT DISTINCT source, day FROM edits),
weekly AS (SELECT source, max(day) AS day FROM daily GROUP BY source, (day - 1) // 5),
planned AS (
  SELECT source, 0 AS day, 'full' AS kind FROM (SELECT DISTINCT source FROM docs)
  UNION ALL SELECT source, day, 'full' FROM weekly
  UNION ALL SELECT d.source, d.day, 'incr' FROM daily d ANTI JOIN weekly w ON d.source = w.source AND d.day = w.day
),
snapshots AS (SELECT *, row_number() OVER (ORDER BY day, source) - 1 AS stream_seq FROM planned),
files AS MATERIALIZED (
  SELECT s.stream_seq, s.source AS machine, s.day, s.kind, c.doc_id AS file_no,
    '#' || c.doc_id || ':' || octet_length(encode(c.t)) || chr(10) || c.t AS payload
  FROM snapshots s JOIN content c ON c.source = s.source AND c.day = s.day
  LEFT JOIN edits e ON e.doc_id = c.doc_id AND e.day = s.day
  WHERE s.kind = 'full' OR e.doc_id IS NOT NULL
)"""

#: ch(stream_seq, chunk_no, byte_off, len, h): each line of a payload a chunk.
LINES = """,
cut_lines AS (
  SELECT stream_seq, file_no, idx, CASE WHEN idx < n THEN line || chr(10) ELSE line END AS piece
  FROM (SELECT stream_seq, file_no, unnest(string_split(payload, chr(10))) AS line, generate_subscripts(string_split(payload, chr(10)), 1) AS idx,
          len(string_split(payload, chr(10))) AS n FROM files)
),
ch AS MATERIALIZED (
  SELECT stream_seq, row_number() OVER w - 1 AS chunk_no,
    CAST(coalesce(sum(octet_length(encode(piece))) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS byte_off,
    octet_length(encode(piece)) AS len, sha1(piece) AS h
  FROM cut_lines WHERE piece <> '' WINDOW w AS (PARTITION BY stream_seq ORDER BY file_no, idx)
)"""


def segments(least: int = 14, most: int = 88, primary: int = 17, secondary: int = 9) -> str:
    """sc(seg_id, stream_seq, seg_no, pos, chunk_no, h, len, cut): the successor of every place, then a walk."""
    tail = "CAST('0x' || right(h, 15) AS BIGINT)"
    return f""",
marks AS MATERIALIZED (SELECT stream_seq, chunk_no, {tail} % {primary} = {primary - 1} AS p, {tail} % {secondary} = {secondary - 1} AS q,
  count(*) OVER (PARTITION BY stream_seq) AS n FROM ch),
after AS MATERIALIZED (
  SELECT c.stream_seq, c.chunk_no AS s, CASE
      WHEN a.chunk_no <= c.chunk_no + {most} THEN a.chunk_no
      WHEN c.n - c.chunk_no <= {most} THEN c.n
      WHEN b.chunk_no >= c.chunk_no + {least} THEN b.chunk_no
      ELSE c.chunk_no + {most} END AS e,
    CASE WHEN a.chunk_no <= c.chunk_no + {most} THEN 'primary' WHEN c.n - c.chunk_no <= {most} THEN 'end'
      WHEN b.chunk_no >= c.chunk_no + {least} THEN 'secondary' ELSE 'max' END AS cut
  FROM marks c
  ASOF LEFT JOIN (SELECT * FROM marks WHERE p) a ON a.stream_seq = c.stream_seq AND a.chunk_no >= c.chunk_no + {least}
  ASOF LEFT JOIN (SELECT * FROM marks WHERE q) b ON b.stream_seq = c.stream_seq AND b.chunk_no <= c.chunk_no + {most}
),
walk AS (
  SELECT stream_seq, s, e, cut, CAST(0 AS BIGINT) AS seg_no FROM after WHERE s = 0
  UNION ALL
  SELECT a.stream_seq, a.s, a.e, a.cut, w.seg_no + 1 FROM walk w JOIN after a ON a.stream_seq = w.stream_seq AND a.s = w.e
),
sc AS MATERIALIZED (
  SELECT c.stream_seq * 4294967296 + w.seg_no AS seg_id, c.stream_seq, w.seg_no, c.chunk_no - w.s AS pos, c.chunk_no, c.h, c.len, w.cut
  FROM ch c JOIN walk w ON w.stream_seq = c.stream_seq AND c.chunk_no >= w.s AND c.chunk_no < w.e
)"""


def hooked(bits: int = 1) -> str:
    where = "TRUE" if bits == 0 else f"(CAST('0x' || left(h, 8) AS BIGINT) >> {32 - bits}) = 0"
    return f", hk AS MATERIALIZED (SELECT DISTINCT seg_id, h AS hook FROM sc WHERE {where})"


def found(cap: int | None = 1) -> str:
    """cand(seg_id, hook, m): for each hook of a segment the newest earlier holders."""
    frame = "UNBOUNDED" if cap is None else str(cap)
    return f""",
cand AS MATERIALIZED (SELECT seg_id, hook, unnest(e) AS m FROM (
  SELECT seg_id, hook, list(seg_id) OVER (PARTITION BY hook ORDER BY seg_id ROWS BETWEEN {frame} PRECEDING AND 1 PRECEDING) AS e FROM hk) WHERE len(e) > 0)"""


def rounds(most: int) -> str:
    """champ(seg_id, rank, m, score): one rank of all segments after the other."""
    out = ", o1 AS (SELECT * FROM cand)"
    for r in range(1, most + 1):
        out += f""",
s{r} AS MATERIALIZED (SELECT seg_id, m, count(*) AS score FROM o{r} GROUP BY seg_id, m QUALIFY row_number() OVER (PARTITION BY seg_id ORDER BY count(*) DESC, m DESC) = 1),
v{r} AS MATERIALIZED (SELECT DISTINCT o.seg_id, o.hook FROM o{r} o JOIN s{r} s ON o.seg_id = s.seg_id AND o.m = s.m),
o{r + 1} AS MATERIALIZED (SELECT * FROM o{r} o WHERE NOT EXISTS (SELECT 1 FROM v{r} v WHERE v.seg_id = o.seg_id AND v.hook = o.hook))"""
    each = " UNION ALL ".join(f"SELECT seg_id, {r} AS rank, m, score FROM s{r}" for r in range(1, most + 1))
    return out + f", champ AS MATERIALIZED ({each})"


#: dec(…, verdict, rank, via): every chunk's verdict.
VERDICTS = """,
lists AS MATERIALIZED (SELECT DISTINCT seg_id AS m, h FROM sc),
hit AS MATERIALIZED (SELECT c.seg_id, l.h, min(c.rank) AS rank, arg_min(c.m, c.rank) AS via FROM champ c JOIN lists l ON l.m = c.m GROUP BY c.seg_id, l.h),
dec AS MATERIALIZED (
  SELECT s.*, hit.rank AS hit_rank, hit.via AS hit_via,
    CASE WHEN row_number() OVER (PARTITION BY s.seg_id, s.h ORDER BY s.pos) > 1 THEN 'self' WHEN hit.via IS NOT NULL THEN 'champion' ELSE 'new' END AS verdict
  FROM sc s LEFT JOIN hit ON hit.seg_id = s.seg_id AND hit.h = s.h
)"""

#: Lines of each source's documents as they are, a stream per source: nat(stream_seq, …).
NATURAL = """
files AS MATERIALIZED (
  SELECT dense_rank() OVER (ORDER BY source) - 1 AS stream_seq, source AS machine, 0 AS day, 'full' AS kind, doc_id AS file_no, coalesce(text, '') AS payload
  FROM documents
)"""


def query(body: str, *blocks: str) -> str:
    return "WITH RECURSIVE" + "".join(blocks) + "\n" + body


def lines(body: str) -> str:
    return query(body, DESKTOPS, LINES)


def segmented(body: str, *more: str, spec: tuple = (14, 88, 17, 9)) -> str:
    return query(body, DESKTOPS, LINES, segments(*spec), *more)


def chosen(body: str, *more: str, bits: int = 1, cap: int | None = 1, most: int = 3) -> str:
    return segmented(body, hooked(bits), found(cap), rounds(most), *more)


def decided(body: str, *more: str, **knobs) -> str:
    return chosen(body, VERDICTS, *more, **knobs)


def several(means: tuple, cut: str | None = None) -> str:
    """scg(mean, seg_id, h, len) of several segment sizes; ``cut``: SQL of a frame sc to take instead."""
    out, each = "", []
    for mean in means:
        spec = CutSpec.from_mean(mean)
        out += re.sub(r"\b(marks|after|walk|sc)\b", rf"\1_{mean}", cut or segments(spec.least, spec.most, spec.primary, spec.secondary))
        each.append(f"SELECT {mean} AS mean, seg_id, h, len FROM sc_{mean}")
    return out + f""",
scg AS MATERIALIZED ({" UNION ALL ".join(each)})"""


#: sc of segments by a goal of 8192 bytes.
FIXED = """,
fx AS MATERIALIZED (SELECT stream_seq, chunk_no, len, byte_off, byte_off + len AS upto, count(*) OVER (PARTITION BY stream_seq) AS n FROM ch),
nx AS MATERIALIZED (SELECT a.stream_seq, a.chunk_no AS s, coalesce((SELECT min(b.chunk_no) FROM fx b WHERE b.stream_seq = a.stream_seq AND b.chunk_no > a.chunk_no AND b.upto - a.byte_off > 8192), a.n) AS e FROM fx a),
walk AS (SELECT stream_seq, s, e, CAST(0 AS BIGINT) AS seg_no FROM nx WHERE s = 0
  UNION ALL SELECT x.stream_seq, x.s, x.e, w.seg_no + 1 FROM walk w JOIN nx x ON x.stream_seq = w.stream_seq AND x.s = w.e),
sc AS MATERIALIZED (SELECT c.stream_seq * 4294967296 + w.seg_no AS seg_id, c.h, c.len FROM ch c JOIN walk w ON w.stream_seq = c.stream_seq AND c.chunk_no >= w.s AND c.chunk_no < w.e)"""

#: The desktops with a full of every machine that is on, every day.
ONLY_FULLS = DESKTOPS[: DESKTOPS.index("planned AS")] + f"""planned AS (
  SELECT source, 0 AS day, 'full' AS kind FROM (SELECT DISTINCT source FROM docs)
  UNION ALL SELECT source, day, 'full' FROM (SELECT DISTINCT source FROM docs) CROSS JOIN (SELECT unnest(range(1, 11)) AS day) WHERE {DICE.format("source || ':on:' || day")} % 10 < 9
),
""" + DESKTOPS[DESKTOPS.index("snapshots AS") :]


def nearest(body: str, means: tuple = (32,), most: int = 10) -> str:
    """near(segment_mean, m, kept, dup_left_pct): the near-best choice of 0 .. most earlier segments, by bytes."""
    numbers = ", ".join(f"({i}, {mean})" for i, mean in enumerate(means))
    weighted = rounds(most).replace("count(*) AS score", "sum(w)::BIGINT AS score").replace("ORDER BY count(*) DESC", "ORDER BY sum(w) DESC")
    return query(
        body, DESKTOPS, LINES, several(means),
        f""",
cells(g, mean) AS (VALUES {numbers}),
ow AS MATERIALIZED (SELECT g, mean, seg_id, h AS hook, min(len) AS w FROM scg JOIN cells USING (mean) GROUP BY ALL),
cand AS MATERIALIZED (SELECT (a.g::BIGINT << 50) + a.seg_id AS seg_id, a.hook, a.w, b.seg_id AS m FROM ow a JOIN ow b ON a.g = b.g AND a.hook = b.hook AND b.seg_id < a.seg_id)""",
        weighted,
        f""",
rk AS MATERIALIZED (SELECT o.g, o.seg_id, o.hook, min(c.rank) AS r FROM champ c JOIN ow o ON o.g = c.seg_id >> 50 AND o.seg_id = c.seg_id & 1125899906842623
  JOIN ow l ON l.g = o.g AND l.seg_id = c.m AND l.hook = o.hook GROUP BY ALL),
left_ AS MATERIALIZED (SELECT o.mean, coalesce(rk.r, 99) AS r, count(*) AS n FROM ow o LEFT JOIN rk ON rk.g = o.g AND rk.seg_id = o.seg_id AND rk.hook = o.hook GROUP BY ALL),
totals AS (SELECT mean, count(*) AS n_chunks, count(DISTINCT h) AS n_unique FROM scg GROUP BY mean),
near AS (SELECT mean AS segment_mean, m::INT AS m, coalesce(sum(n) FILTER (r > m), 0)::BIGINT AS kept, round(100.0 * (coalesce(sum(n) FILTER (r > m), 0) - any_value(n_unique)) / (any_value(n_chunks) - any_value(n_unique)), 6) AS dup_left_pct
  FROM left_ JOIN totals USING (mean), (SELECT unnest(range(0, {most + 1})) AS m) GROUP BY ALL)""",
    )


def grid(body: str, means: tuple = (16, 32, 64), bits: tuple = (1, 2, 3, 4), caps: tuple = (1,), most: int = 10, show: tuple = (10,), desktops: str = DESKTOPS, cut: str | None = None) -> str:
    """res(segment_mean, bits, cap, m, …): totals of every combination; cap 0: no cap.

    The cells of the grid are numbered, and the number stands in the bits of seg_id above 50, so
    that the rounds of all cells are those of one.
    """
    blocks, cells = [desktops, LINES], [(mean, b, c) for mean in means for b in bits for c in caps]
    blocks.append(several(means, cut))
    values = ", ".join(f"({i}, {mean}, {b}, {c or 0})" for i, (mean, b, c) in enumerate(cells))
    asked = " UNION ALL ".join(
        f"SELECT g.g, h.seg_id, h.hook, unnest(list(h.seg_id) OVER (PARTITION BY g.g, h.hook ORDER BY h.seg_id ROWS BETWEEN {c or 'UNBOUNDED'} PRECEDING AND 1 PRECEDING)) AS m FROM cells g JOIN hks h ON h.mean = g.mean AND h.lead >> (32 - g.bits) = 0 WHERE g.cap = {c or 0}"
        for c in caps
    )
    shown = ", ".join(f"({m})" for m in show)
    blocks.append(f""",
cells(g, mean, bits, cap) AS (VALUES {values}),
hks AS MATERIALIZED (SELECT DISTINCT mean, seg_id, h AS hook, CAST('0x' || left(h, 8) AS BIGINT) AS lead FROM scg),
cand AS MATERIALIZED (SELECT (g::BIGINT << 50) + seg_id AS seg_id, hook, m FROM ({asked}) WHERE m IS NOT NULL)""")
    blocks.append(rounds(most))
    blocks.append(f""",
lst AS MATERIALIZED (SELECT mean, seg_id, h, min(len) AS len FROM scg GROUP BY ALL),
chg AS MATERIALIZED (SELECT (seg_id >> 50)::INT AS g, seg_id & 1125899906842623 AS seg_id, rank, m FROM champ),
rk AS MATERIALIZED (SELECT c.g, c.seg_id, l.h, min(c.rank) AS r FROM chg c JOIN cells ON cells.g = c.g JOIN lst l ON l.mean = cells.mean AND l.seg_id = c.m GROUP BY ALL),
sums AS MATERIALIZED (SELECT cells.*, coalesce(rk.r, 99) AS r, count(*) AS n, sum(o.len)::BIGINT AS b
  FROM cells JOIN lst o ON o.mean = cells.mean LEFT JOIN rk ON rk.g = cells.g AND rk.seg_id = o.seg_id AND rk.h = o.h GROUP BY ALL),
kept AS (SELECT s.g, s.mean, s.bits, s.cap, t.m, sum(n) FILTER (r > t.m)::BIGINT AS kept_chunks, sum(b) FILTER (r > t.m)::BIGINT AS kept_bytes FROM sums s, (VALUES {shown}) t(m) GROUP BY ALL),
totals AS (SELECT mean, count(DISTINCT seg_id) AS n_segments, count(DISTINCT h) AS n_unique, count(*) AS n_chunks, sum(len)::BIGINT AS bytes FROM scg GROUP BY mean),
once AS (SELECT mean, sum(len)::BIGINT AS unique_bytes FROM (SELECT mean, h, min(len) AS len FROM scg GROUP BY ALL) GROUP BY mean),
res AS (SELECT k.mean AS segment_mean, k.bits, k.cap, k.m, kept_chunks, kept_bytes, n_segments, n_unique,
    (SELECT count(*) FROM chg c WHERE c.g = k.g AND c.rank <= k.m) AS n_loads, round(bytes / unique_bytes, 6) AS exact_df, round(bytes / kept_bytes, 6) AS df,
    round(100.0 * (kept_chunks - n_unique) / (n_chunks - n_unique), 6) AS dup_left_pct, round((SELECT count(*) FROM chg c WHERE c.g = k.g AND c.rank <= k.m) / n_segments, 6) AS loads_per_segment,
    round((SELECT count(*) FROM chg c WHERE c.g = k.g AND c.rank <= k.m) / (bytes / 1048576.0), 6) AS loads_per_mb, round(n_chunks / n_segments / power(2.0, k.bits), 6) AS hooks_per_segment
  FROM kept k JOIN totals USING (mean) JOIN once USING (mean))""")
    return query(body, *blocks)


def byte_chunks(body: str, least: int = 29, most: int = 177, primary: int = 35, secondary: int = 17) -> str:
    """chunks(stream_seq, chunk_no, byte_off, len, cut) of each source's bytes, by fingerprints of 16 bytes."""
    # successors of 2, 4, ... 64 steps, a walk by 64, then the places between
    jumps = ",\n".join(f"a{2 * k} AS MATERIALIZED (SELECT x.stream_seq, x.s, y.e FROM a{k} x JOIN a{k} y ON y.stream_seq = x.stream_seq AND y.s = x.e)" for k in (1, 2, 4, 8, 16, 32))
    places = ",\n".join(f"j{k} AS MATERIALIZED (SELECT * FROM j{2 * k} UNION SELECT a.stream_seq, a.e FROM j{2 * k} j JOIN a{k} a ON a.stream_seq = j.stream_seq AND a.s = j.s)" for k in (32, 16, 8, 4, 2, 1))
    weights = [pow(257, k, (1 << 31) - 1) for k in range(16)]
    terms = " + ".join(f"coalesce(lag(b, {k}) OVER w, 0) * {weights[k]}" if k else "b" for k in range(16))
    return query(
        body,
        NATURAL,
        f""",
hexes AS (SELECT stream_seq, hex(encode(payload)) AS x, sum(octet_length(encode(payload))) OVER (PARTITION BY stream_seq ORDER BY file_no) - octet_length(encode(payload)) AS off FROM files),
parts AS (SELECT stream_seq, off + 256 * k AS off, substr(x, 512 * k + 1, 512) AS y FROM (SELECT *, unnest(range(0, (length(x) + 511) // 512)) AS k FROM hexes)),
bytes AS MATERIALIZED (SELECT stream_seq, CAST(off + j AS BIGINT) AS i, hx, CAST('0x' || hx AS BIGINT) AS b, count(*) OVER (PARTITION BY stream_seq) AS n
  FROM (SELECT stream_seq, off, j, substr(y, 2 * j + 1, 2) AS hx FROM (SELECT *, unnest(range(0, length(y) // 2)) AS j FROM parts))),
fp AS MATERIALIZED (SELECT stream_seq, i, n, ({terms}) % 2147483647 AS f FROM bytes WINDOW w AS (PARTITION BY stream_seq ORDER BY i)),
prim AS MATERIALIZED (SELECT stream_seq, i + 1 AS p FROM fp WHERE f % {primary} = {primary - 1}),
second AS MATERIALIZED (SELECT stream_seq, i + 1 AS p FROM fp WHERE f % {secondary} = {secondary - 1}),
after AS MATERIALIZED (
  SELECT c.stream_seq, c.i AS s, CASE WHEN a.p <= c.i + {most} THEN a.p WHEN c.n - c.i <= {most} THEN c.n
      WHEN b.p >= c.i + {least} THEN b.p ELSE c.i + {most} END AS e
  FROM fp c ASOF LEFT JOIN prim a ON a.stream_seq = c.stream_seq AND a.p >= c.i + {least}
  ASOF LEFT JOIN second b ON b.stream_seq = c.stream_seq AND b.p <= c.i + {most}
),
a1 AS MATERIALIZED (SELECT stream_seq, s, e FROM after UNION ALL SELECT DISTINCT stream_seq, n, n FROM fp),
{jumps},
j64 AS (SELECT DISTINCT stream_seq, CAST(0 AS BIGINT) AS s FROM fp UNION SELECT a.stream_seq, a.e FROM j64 j JOIN a64 a ON a.stream_seq = j.stream_seq AND a.s = j.s),
{places},
walk AS (SELECT p.stream_seq, p.s, a.e, row_number() OVER (PARTITION BY p.stream_seq ORDER BY p.s) - 1 AS chunk_no FROM j1 p JOIN a1 a ON a.stream_seq = p.stream_seq AND a.s = p.s WHERE a.e > p.s),
cut AS (SELECT y.stream_seq, y.i, y.hx, sum(CASE WHEN w.s IS NULL THEN 0 ELSE 1 END) OVER (PARTITION BY y.stream_seq ORDER BY y.i) - 1 AS chunk_no
  FROM bytes y LEFT JOIN walk w ON w.stream_seq = y.stream_seq AND w.s = y.i),
chunks AS MATERIALIZED (SELECT stream_seq, CAST(chunk_no AS BIGINT) AS chunk_no, min(i) AS byte_off, count(*) AS len, sha1(unhex(string_agg(hx, '' ORDER BY i))) AS hash FROM cut GROUP BY stream_seq, chunk_no)""",
    )
