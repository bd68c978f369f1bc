"""SQL twins of the methods, for DuckDB: the sequential rules written as recursive queries."""

from __future__ import annotations

import math

from ..params import Params

USERS = "SELECT row_number() OVER (ORDER BY ts, event_id) AS pos, user_id AS item FROM events"
UNIQUES = "SELECT row_number() OVER (ORDER BY ts, event_id) AS pos, event_id AS item FROM events"
KEYS = "SELECT row_number() OVER (ORDER BY ts, event_id) AS pos, CAST(json_extract_string(props, '$.k') AS BIGINT) AS item FROM events"
FLOWS = "SELECT row_number() OVER (ORDER BY ts, event_id) AS pos, concat_ws('|', user_id, event_type) AS item FROM events"
PARTS = """SELECT row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_quantity) AS pos, l_partkey AS item FROM lineitem"""
TOKENS = """SELECT row_number() OVER (ORDER BY doc_id, place) AS pos, item FROM (SELECT doc_id, generate_subscripts(w, 1) AS place, unnest(w) AS item
    FROM (SELECT doc_id, regexp_extract_all(lower(text), '\\p{L}+') AS w FROM documents))"""

BRANDS = """SELECT dense_rank() OVER (ORDER BY o) AS tid, i AS item FROM (SELECT DISTINCT l_orderkey AS o, id AS i FROM lineitem JOIN part ON l_partkey = p_partkey
    JOIN (SELECT p_brand AS name, row_number() OVER (ORDER BY p_brand) AS id FROM (SELECT DISTINCT p_brand FROM part)) ON p_brand = name)"""
NAMES = """SELECT dense_rank() OVER (ORDER BY o) AS tid, i AS item FROM (SELECT DISTINCT o_custkey * 10000 + year(o_orderdate) AS o, id AS i FROM lineitem
    JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey
    JOIN (SELECT p_name AS name, row_number() OVER (ORDER BY p_name) AS id FROM (SELECT DISTINCT p_name FROM part)) ON p_name = name)"""
DOC_WORDS = "SELECT DISTINCT doc_id AS tid, unnest(regexp_extract_all(lower(text), '\\p{L}+')) AS item FROM documents"
PAGE_WORDS = r"""SELECT DISTINCT page_id AS tid, unnest(regexp_extract_all(lower(regexp_replace(regexp_replace(
    regexp_replace(html, '(?is)<script.*?</script>|<style.*?</style>|<!--.*?-->', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'), '&#?\w+;', ' ', 'g')), '\p{L}+')) AS item FROM pages"""


def u32(seed: int, *columns: str) -> str:
    parts = ", ':', ".join(columns)
    return f"CAST(concat('0x', substr(md5(concat('{seed}:', {parts})), 1, 8)) AS BIGINT)"


def epoch(pos: str, t: int) -> str:
    q = f"(({pos} + {2 * t - 1}) // {2 * t} - 1)"
    return f"CASE WHEN {q} = 0 THEN 0 ELSE length(bin({q})) END"


def lossy(stream: str, p: Params, more: str = "", by: str = "item", where: str = "true") -> str:
    """CTEs up to ``entries`` (``by``, f, delta): each key's buckets walked one after another. ``more``: further stream columns."""
    w = p.width
    return f"""WITH RECURSIVE s AS (SELECT *{more} FROM ({stream})), n AS (SELECT count(*) AS n FROM s),
        c AS (SELECT {by}, (pos - 1) // {w} + 1 AS b, count(*) AS k FROM s WHERE {where} GROUP BY ALL),
        o AS (SELECT *, row_number() OVER (PARTITION BY {by} ORDER BY b) AS r FROM c),
        walk AS (SELECT {by}, r, CAST(k AS BIGINT) AS f, CAST(b - 1 AS BIGINT) AS delta FROM o WHERE r = 1
            UNION ALL SELECT {", ".join(f"o.{x.strip()}" for x in by.split(","))}, o.r, CASE WHEN walk.f + walk.delta <= o.b - 1 THEN o.k ELSE walk.f + o.k END,
                CASE WHEN walk.f + walk.delta <= o.b - 1 THEN o.b - 1 ELSE walk.delta END
            FROM walk JOIN o ON {" AND ".join(f"o.{x.strip()} = walk.{x.strip()}" for x in by.split(","))} AND o.r = walk.r + 1),
        last AS (SELECT * FROM walk QUALIFY row_number() OVER (PARTITION BY {by} ORDER BY r DESC) = 1)"""


def lossy_entries(stream: str, p: Params) -> str:
    return f"{lossy(stream, p)} SELECT item, f, delta FROM last, n WHERE f + delta > n // {p.width}"


def lossy_batched(stream: str, p: Params, beta: int, admit: str, final: bool) -> str:
    w, wide = p.width, p.width * beta
    num, den = p.support.numerator, p.support.denominator
    first, started = f"((o.b - 1) * {beta})", f"(least(o.b * {beta}, (n + {w - 1}) // {w}) - (o.b - 1) * {beta})"
    ends = f"(CASE WHEN {str(final).lower()} AND o.b = (n - 1) // {wide} + 1 THEN {num} * n // {den} ELSE least(o.b * {beta}, n // {w}) END)"
    enter = f"(o.k {'>=' if admit == 'ge' else '>'} {started}" + (f" AND (o.b < (n - 1) // {wide} + 1 OR o.k + {first} > {ends})" if final else "") + ")"
    alive = f"(walk.f > 0 AND (walk.b = o.b - 1 OR walk.f + walk.d > {first}))"
    rest = f"{num} * n // {den}" if final else f"n // {w}"
    return f"""WITH RECURSIVE s AS ({stream}), n AS (SELECT count(*) AS n FROM s),
        c AS (SELECT item, (pos - 1) // {wide} + 1 AS b, count(*) AS k FROM s GROUP BY ALL),
        o AS (SELECT *, row_number() OVER (PARTITION BY item ORDER BY b) AS r FROM c),
        walk AS (SELECT item, r, b, CAST(CASE WHEN {enter} THEN k ELSE 0 END AS BIGINT) AS f, CAST(CASE WHEN {enter} THEN {first} ELSE 0 END AS BIGINT) AS d FROM o, n WHERE r = 1
            UNION ALL SELECT o.item, o.r, o.b,
                CASE WHEN {alive} THEN CASE WHEN walk.f + o.k + walk.d > {ends} THEN walk.f + o.k ELSE 0 END WHEN {enter} THEN o.k ELSE 0 END,
                CASE WHEN {alive} THEN CASE WHEN walk.f + o.k + walk.d > {ends} THEN walk.d ELSE 0 END WHEN {enter} THEN {first} ELSE 0 END
            FROM walk JOIN o ON o.item = walk.item AND o.r = walk.r + 1, n),
        last AS (SELECT * FROM walk QUALIFY row_number() OVER (PARTITION BY item ORDER BY r DESC) = 1)
        SELECT item, f, d AS delta FROM last, n WHERE f > 0 AND (b = (n - 1) // {wide} + 1 OR f + d > {rest})"""


def merged(stream: str, p: Params, shards: int) -> str:
    w = p.width
    inner = f"SELECT item, shard, row_number() OVER (PARTITION BY shard ORDER BY pos) AS pos FROM (SELECT *, pos % {shards} AS shard FROM ({stream}))"
    return f"""{lossy(inner, p, by="shard, item")}, t AS (SELECT shard, count(*) // {w} AS b FROM s GROUP BY 1)
        SELECT item, CAST(sum(f) AS BIGINT) AS f, CAST(sum(delta - b) + (SELECT sum(b) FROM t) AS BIGINT) AS delta FROM last JOIN t USING (shard) WHERE f + delta > b GROUP BY 1"""


def trace(stream: str, p: Params, at: list[int]) -> str:
    probes = ", ".join(f"({x})" for x in at)
    w = p.width
    inner = f"SELECT x.pos, x.item, probe FROM ({stream}) AS x, (VALUES {probes}) AS t(probe) WHERE x.pos <= probe"
    return f"""{lossy(inner, p, by="probe, item")} SELECT CAST(t.probe AS BIGINT) AS pos, count(l.item) AS entries FROM (VALUES {probes}) AS t(probe)
        LEFT JOIN (SELECT * FROM last WHERE f + delta > least(probe, (SELECT count(*) FROM ({stream}))) // {w}) AS l ON l.probe = t.probe GROUP BY 1"""


def sticky_exact(stream: str, p: Params, seed: int = 42) -> str:
    return f"""WITH s AS (SELECT *, {u32(seed, "pos")} AS u FROM ({stream})), n AS (SELECT count(*) AS n FROM s), e AS (SELECT {epoch("n", p.sticky_t)} AS e FROM n),
        b AS (SELECT item, min(pos) AS first FROM s, e WHERE (u << e) < 4294967296 GROUP BY 1)
        SELECT item, count(*) AS f FROM s JOIN b USING (item) WHERE pos >= first GROUP BY 1"""


def sticky_fair(stream: str, p: Params, seed: int = 42) -> str:
    t = p.sticky_t
    return f"""WITH RECURSIVE s AS (SELECT *, {u32(seed, "pos")} AS u, {epoch("pos", t)} AS e FROM ({stream})), n AS (SELECT {epoch("count(*)", t)} AS last FROM s),
        g AS (SELECT item, e, min(pos) FILTER ((u << e) < 4294967296) AS first FROM s GROUP BY ALL),
        h AS (SELECT item, e, count(*) AS c, count(*) FILTER (pos >= first) AS a FROM s JOIN g USING (item, e) GROUP BY ALL),
        i AS (SELECT DISTINCT item FROM s),
        walk AS (SELECT i.item, 0 AS e, CAST(coalesce(h.a, 0) AS BIGINT) AS f FROM i LEFT JOIN h ON h.item = i.item AND h.e = 0
            UNION ALL SELECT walk.item, walk.e + 1, CASE WHEN walk.f > 32 - length(bin({u32(seed, "walk.item", "walk.e + 1")}))
                THEN walk.f - (32 - length(bin({u32(seed, "walk.item", "walk.e + 1")}))) + coalesce(h.c, 0) ELSE coalesce(h.a, 0) END
            FROM walk JOIN n ON walk.e < n.last LEFT JOIN h ON h.item = walk.item AND h.e = walk.e + 1)
        SELECT item, f FROM walk, n WHERE e = last AND f > 0"""


def exact_sets(baskets: str, least: str, sizes: int = 3) -> str:
    """CTEs up to ``sets`` (itemset, n): all sets of up to three items in at least ``least`` baskets."""
    return f"""WITH o AS (SELECT * FROM ({baskets})), n AS (SELECT count(DISTINCT tid) AS n FROM o),
        l1 AS (SELECT item AS a, count(*) AS n FROM o GROUP BY 1 HAVING count(*) >= {least}), q AS (SELECT o.tid, o.item FROM o JOIN l1 ON o.item = l1.a),
        l2 AS (SELECT x.item AS a, y.item AS b, count(*) AS n FROM q x JOIN q y ON x.tid = y.tid AND x.item < y.item GROUP BY 1, 2 HAVING count(*) >= {least}),
        l3 AS (SELECT x.item AS a, y.item AS b, z.item AS c, count(*) AS n FROM q x JOIN q y ON x.tid = y.tid AND x.item < y.item JOIN q z ON y.tid = z.tid AND y.item < z.item
            WHERE {sizes} > 2 GROUP BY 1, 2, 3 HAVING count(*) >= {least}),
        sets AS (SELECT [a] AS itemset, n FROM l1 UNION ALL SELECT [a, b], n FROM l2 UNION ALL SELECT [a, b, c], n FROM l3)"""


def lossy_sets(baskets: str, p: Params, beta: int, sizes: int = 2, admit: str = "ge", final: bool = False, singles: bool = False) -> str:
    """CTEs up to ``entries`` (itemset, f, delta): sets of one and two (and three) items walked batch by batch."""
    w = p.width
    num, den = p.support.numerator, p.support.denominator
    more = 0 if admit == "ge" else 1
    drop = f"CASE WHEN {str(final).lower()} AND b = bmax THEN {num} * nn // {den} ELSE least(b * {beta}, nn // {w}) END"
    out = f"""WITH RECURSIVE o AS MATERIALIZED (SELECT *, (tid - 1) // {w * beta} + 1 AS b FROM ({baskets})), t AS (SELECT max(tid) AS nn, (max(tid) - 1) // {w * beta} + 1 AS bmax FROM o),
        bt AS (SELECT b, (b - 1) * {beta} AS born, least(b * {beta}, (nn + {w - 1}) // {w}) - (b - 1) * {beta} + {more} AS enter, {drop} AS floor_, b = bmax AS ending, least(b * {w * beta}, nn) AS upto
            FROM (SELECT unnest(range(1, bmax + 1)) AS b, nn, bmax FROM t)),
        c1 AS (SELECT [item] AS x, [item][:0] AS prefix, b, count(*) AS k FROM o GROUP BY item, b)"""
    if singles:
        out += f""",
        a0 AS (SELECT y.x, bt.b FROM (SELECT DISTINCT x FROM c1) y, bt WHERE (SELECT coalesce(sum(k), 0) FROM c1 WHERE c1.x = y.x AND c1.b <= bt.b) * {p.error.denominator} >= bt.upto * {p.error.numerator})"""
    for i in range(1, sizes + 1):
        # a set may live after a batch only if its prefix does
        if i > 1:
            out += f""",
        c{i} AS (SELECT list_append(g.x, o.item) AS x, g.x AS prefix, o.b, count(*) AS k FROM occ{i - 1} g JOIN o ON o.tid = g.tid AND o.item > g.x[-1] GROUP BY ALL)"""
        may = "true" if i == 1 and not singles else (f"EXISTS (SELECT 1 FROM a0 WHERE a0.x = v.x AND a0.b = bt.b)" if i == 1 else f"EXISTS (SELECT 1 FROM alive{i - 1} a WHERE a.x = v.prefix AND a.b = bt.b)")
        enter = "coalesce(c.k, 0) >= bt.enter AND coalesce(c.k, 0) > 0" + (" AND (NOT bt.ending OR c.k + bt.born > bt.floor_)" if final else "")
        out += f""",
        ok{i} AS MATERIALIZED (SELECT v.x, bt.b, coalesce(c.k, 0) AS k, {may} AS may, {enter} AS enters, bt.born, bt.floor_ FROM (SELECT DISTINCT x, prefix FROM c{i}) v CROSS JOIN bt LEFT JOIN c{i} c ON c.x = v.x AND c.b = bt.b),
        w{i} AS (SELECT x, CAST(0 AS BIGINT) AS b, CAST(0 AS BIGINT) AS f, CAST(0 AS BIGINT) AS d FROM (SELECT DISTINCT x FROM c{i})
            UNION ALL SELECT k.x, k.b,
                CASE WHEN NOT k.may THEN 0 WHEN w.f > 0 THEN CASE WHEN w.f + k.k + w.d > k.floor_ THEN w.f + k.k ELSE 0 END WHEN k.enters THEN k.k ELSE 0 END,
                CASE WHEN NOT k.may THEN 0 WHEN w.f > 0 THEN w.d WHEN k.enters THEN k.born ELSE 0 END
            FROM w{i} w JOIN ok{i} k ON k.x = w.x AND k.b = w.b + 1),
        alive{i} AS MATERIALIZED (SELECT x, b, f, d FROM w{i} WHERE f > 0)"""
        if i < sizes:
            source = "(SELECT tid, [item] AS x, b FROM o)" if i == 1 else f"(SELECT g.tid, list_append(g.x, o.item) AS x, o.b FROM occ{i - 1} g JOIN o ON o.tid = g.tid AND o.item > g.x[-1])"
            out += f""",
        occ{i} AS MATERIALIZED (SELECT z.tid, z.x FROM {source} z JOIN alive{i} a ON a.x = z.x AND a.b = z.b)"""
    union = " UNION ALL ".join(f"SELECT x, b, f, d FROM alive{i}" for i in range(1, sizes + 1))
    return out + f""",
        living AS ({union}), entries AS (SELECT x AS itemset, f, d AS delta FROM living, t WHERE b = bmax)"""


def zipf(n: int, exponent: float = 1.25, seed: int = 7) -> str:
    return f"SELECT pos, CAST(least(floor(pow(({u32(seed, 'pos')} + 1) / 4294967296.0, {-1 / (exponent - 1)})), 9e15) AS BIGINT) AS item FROM (SELECT unnest(range(1, {n + 1})) AS pos)"


def sizes(name: str, stream: str, p: Params) -> str:
    """One row of synopsis sizes."""
    e = float(p.error)
    deterministic = f"CAST(floor(greatest(1.0, ln(greatest(exp(1), {e} * n))) / {e}) AS BIGINT)"
    return f"""SELECT '{name}' AS stream, '{float(p.support)}' AS support, n, (SELECT count(*) FROM ({lossy_entries(stream, p)})) AS deterministic, (SELECT count(*) FROM ({sticky_exact(stream, p)})) AS sticky,
        {deterministic} AS deterministic_bound, CAST({int(2 / e * math.log(1 / float(p.support * p.delta)))} AS BIGINT) AS sticky_bound FROM (SELECT count(*) AS n FROM ({stream}))"""


def sizes_over_time(stream: str, p: Params) -> str:
    w, t = p.width, p.sticky_t
    inner = f"SELECT x.pos, x.item, probe FROM ({stream}) AS x JOIN (SELECT unnest([n * k // 8 FOR k IN range(1, 9)]) AS probe FROM (SELECT count(*) AS n FROM ({stream}))) ON x.pos <= probe"
    return f"""{lossy(inner, p, by="probe, item")}, d AS (SELECT probe, count(*) FILTER (f + delta > probe // {w}) AS deterministic FROM last GROUP BY 1),
        k AS (SELECT probe, count(DISTINCT item) FILTER (({u32(42, "pos")} << {epoch("probe", t)}) < 4294967296) AS sticky FROM s GROUP BY 1)
        SELECT CAST(probe AS BIGINT) AS pos, deterministic, sticky FROM d JOIN k USING (probe)"""


def failures(stream: str, p: Params, seed: int) -> str:
    s, gap = p.support, p.support - p.error
    return f"""SELECT CAST({seed} AS BIGINT) AS seed, count(*) FILTER (m * {s.denominator} > {s.numerator} * n AND (f IS NULL OR f * {gap.denominator} < {gap.numerator} * n)) AS missed,
        count(*) FILTER (f * {gap.denominator} >= {gap.numerator} * n) AS reported
        FROM (SELECT item, count(*) AS m FROM ({stream}) GROUP BY 1) LEFT JOIN ({sticky_exact(stream, p, seed)}) USING (item), (SELECT count(*) AS n FROM ({stream}))"""


def batches(baskets: str, p: Params, buffer_bytes: int) -> str:
    """The batches of a buffer: buckets that begin within the same ``buffer_bytes``."""
    return f"""SELECT DISTINCT begin // {buffer_bytes} AS batch FROM (SELECT b, 4 * (sum(ids) OVER (ORDER BY b) - ids) AS begin
        FROM (SELECT (tid - 1) // {p.width} AS b, count(*) AS ids FROM ({baskets}) GROUP BY 1))"""
