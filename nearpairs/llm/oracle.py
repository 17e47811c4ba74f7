"""DuckDB SQL of the training-data queries that SQL can express over whole tables."""

from __future__ import annotations

from collections.abc import Sequence

from nearpairs.llm.sharding import MULTIPLIER, UNIT

EXACT_DEDUP = """
SELECT doc_id, max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS keep_id,
       count(*) OVER (PARTITION BY coalesce(text, '')) AS group_size,
       row_number() OVER (PARTITION BY coalesce(text, '') ORDER BY doc_id DESC) = 1 AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents"""


def _crc_steps() -> list[int]:
    """What four bits at the low end of a CRC-32 register turn into when they are shifted out."""
    steps = []
    for value in range(16):
        for _ in range(4):
            value = value >> 1 ^ (0xEDB88320 if value & 1 else 0)
        steps.append(value)
    return steps


def sharding(shards: int) -> str:
    """The walk of jump consistent hashing as a recursive query; checksums four bits at a time."""
    steps = ", ".join(map(str, _crc_steps()))

    def fold(c: str, b: str) -> str:
        return f"xor({c} >> 4, crc_step[(xor({c}, {b}) & 15) + 1])"

    byte = fold(fold('c', 'b & 15'), 'b >> 4')
    return f"""
WITH RECURSIVE d AS (
    SELECT row_number() OVER () AS n, doc_id, coalesce(text, '') AS t FROM documents),
walk AS (
    SELECT n, CASE WHEN doc_id < 0 THEN doc_id::HUGEINT + 18446744073709551616 ELSE coalesce(doc_id, 0)::HUGEINT END AS state,
           -1::BIGINT AS b, 0::BIGINT AS j
    FROM d
    UNION ALL
    SELECT n, next, j, floor((j + 1) * ({UNIT} / ((next // 8589934592) + 1)::DOUBLE))::BIGINT
    FROM (SELECT n, j, (state * {MULTIPLIER} + 1) % 18446744073709551616 AS next FROM walk WHERE j < {shards})),
placed AS (SELECT n, b AS shard, CASE WHEN j = {shards} THEN {shards} ELSE b END AS grown FROM walk WHERE j >= {shards}),
sums AS (
    SELECT n, doc_id, strlen(t) + 1 AS size,
           xor(list_reduce(list_prepend(4294967295::BIGINT, list_transform(regexp_extract_all(hex(t), '..'), lambda x: ('0x' || x)::BIGINT)),
                           lambda c, b: {byte}), 4294967295::BIGINT) AS text_crc32
    FROM (SELECT *, [{steps}]::BIGINT[] AS crc_step FROM d))
SELECT doc_id, size, text_crc32, 'key' AS law, shard::INT AS shard,
       row_number() OVER (PARTITION BY shard ORDER BY doc_id, text_crc32, size) - 1 AS slot, grown::INT AS grown_shard
FROM sums JOIN placed USING (n)"""


def near_copies(numerator: int, denominator: int, width: int) -> str:
    """Classes and numbers of links by the exact similarity of all pairs with a common shingle."""
    return f"""
WITH RECURSIVE t AS (
    SELECT coalesce(text, '') AS body, min(doc_id) AS rep, count(*) AS n FROM documents GROUP BY 1),
w AS (SELECT rep, regexp_extract_all(body, '[^\\t\\n\\x0b\\f\\r ]+') AS words FROM t),
s AS (
    SELECT rep, unnest(CASE WHEN len(words) = 0 THEN []
                            WHEN len(words) < {width} THEN [array_to_string(words, ' ')]
                            ELSE list_distinct(list_transform(range(1, len(words) - {width} + 2), lambda i: array_to_string(words[i : i + {width} - 1], ' '))) END) AS shingle
    FROM w),
sizes AS (SELECT rep, count(*) AS size FROM s GROUP BY rep),
common AS (SELECT a.rep AS x, b.rep AS y, count(*) AS n FROM s AS a JOIN s AS b ON a.shingle = b.shingle AND a.rep <> b.rep GROUP BY 1, 2),
link AS (
    SELECT x, y FROM common JOIN sizes AS p ON p.rep = x JOIN sizes AS q ON q.rep = y
    WHERE common.n * {denominator} >= {numerator} * (p.size + q.size - common.n)),
reach AS (SELECT rep AS node, rep AS root FROM t UNION SELECT y, root FROM reach JOIN link ON x = node),
class AS (SELECT node, min(root) AS class_id FROM reach GROUP BY node),
links AS (SELECT x AS node, sum(t.n) AS n FROM link JOIN t ON t.rep = y GROUP BY x)
SELECT doc_id, class_id, (coalesce(links.n, 0) + t.n - 1)::BIGINT AS n_links
FROM documents JOIN t ON coalesce(text, '') = body JOIN class ON class.node = t.rep LEFT JOIN links ON links.node = t.rep"""


def url_filter(rules: Sequence[tuple[str, str]], order: int, alphabet: int, scale: int) -> str:
    """Rules by length; for other URLs the two character models, counted level by level."""
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    ranked = sorted(rules, key=lambda r: (-len(r[1]), r[0] != "block", r[1]))

    def choose(pick: int) -> str:
        arms = []
        for rule in ranked:
            site, slash, rest = rule[1].partition("/")
            arms.append(f"WHEN (host = '{site}' OR ends_with(host, '.{site}')) AND starts_with(path, '{slash}{rest}') THEN '{rule[pick]}'")
        return f"CASE {' '.join(arms)} END"

    levels = [f"g{order} AS (SELECT gram, count(*) FILTER (accepted) AS a, count(*) FILTER (NOT accepted) AS r FROM win WHERE accepted IS NOT NULL GROUP BY gram)"]
    for k in range(order - 1, -1, -1):
        levels.append(f"g{k} AS (SELECT substr(gram, 2) AS gram, sum(a) AS a, sum(r) AS r FROM g{k + 1} GROUP BY 1)")
    for k in range(order + 1):
        levels.append(
            f"c{k} AS (SELECT substr(gram, 1, {k}) AS context, sum(a) AS na, sum(r) AS nr, count(*) FILTER (a > 0) AS ta, count(*) FILTER (r > 0) AS tr FROM g{k} GROUP BY 1)"
        )
        below = f"1.0::DOUBLE / {alphabet} AS la, 1.0::DOUBLE / {alphabet} AS lr FROM g{k}" if k == 0 else f"l.pa AS la, l.pr AS lr FROM g{k} JOIN p{k - 1} AS l ON l.gram = substr(g{k}.gram, 2)"
        levels.append(
            f"p{k} AS (SELECT gram, a, r, CASE WHEN na > 0 THEN (a + ta * la) / (na + ta) ELSE la END AS pa, CASE WHEN nr > 0 THEN (r + tr * lr) / (nr + tr) ELSE lr END AS pr "
            f"FROM (SELECT g{k}.gram, g{k}.a::DOUBLE AS a, g{k}.r::DOUBLE AS r, {below}) JOIN c{k} ON context = substr(gram, 1, {k}))"
        )
        levels.append(f"d{k} AS (SELECT gram, round((ln(pr) - ln(pa)) * {scale})::BIGINT AS d FROM p{k})")
        levels.append(
            f"b{k} AS (SELECT context, round(((CASE WHEN nr > 0 THEN ln(tr / (nr + tr)) ELSE 0 END) - (CASE WHEN na > 0 THEN ln(ta / (na + ta)) ELSE 0 END)) * {scale})::BIGINT AS d "
            f"FROM c{k})"
        )
    value, joins = "coalesce(d0.d, 0)", [f"LEFT JOIN d0 ON d0.gram = substr(win.gram, {order + 1})"]
    for k in range(1, order + 1):
        value = f"coalesce(d{k}.d, coalesce(b{k}.d, 0) + {value})"
        joins.append(f"LEFT JOIN d{k} ON d{k}.gram = substr(win.gram, {order - k + 1}) LEFT JOIN b{k} ON b{k}.context = substr(win.gram, {order - k + 1}, {k})")
    return f"""
WITH cut AS (
    SELECT page_id, row_number() OVER () AS n, CASE WHEN contains(url, '://') THEN substr(url, position('://' IN url) + 3) ELSE '' END AS rest FROM pages),
parts AS (
    SELECT page_id, n, translate(regexp_extract(rest, '^[^/?#]*'), '{upper}', '{lower}') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM cut),
ruled AS (SELECT *, {choose(1)} AS rule, {choose(0)} AS by_rule FROM parts),
win AS (
    SELECT n, by_rule = 'allow' AS accepted, substr(repeat(chr(2), {order}) || host || path || chr(3), pos, {order + 1}) AS gram
    FROM (SELECT *, unnest(range(1, length(host || path) + 2)) AS pos FROM ruled)),
{", ".join(levels)},
scores AS (SELECT n, sum({value})::DOUBLE / count(*) / {scale} AS score FROM win {" ".join(joins)} GROUP BY n),
classes AS (
    SELECT avg(score) FILTER (by_rule = 'allow') AS low, avg(score) FILTER (by_rule = 'block') AS high,
           stddev_pop(score) FILTER (by_rule = 'allow') AS s_low, stddev_pop(score) FILTER (by_rule = 'block') AS s_high
    FROM ruled JOIN scores USING (n)),
bound AS (SELECT low + (high - low) * CASE WHEN s_low + s_high > 0 THEN s_low / (s_low + s_high) ELSE 0.5 END AS least FROM classes)
SELECT page_id, host, path, rule, coalesce(by_rule, CASE WHEN score > least THEN 'block' ELSE 'allow' END) AS verdict
FROM ruled JOIN scores USING (n) CROSS JOIN bound"""
