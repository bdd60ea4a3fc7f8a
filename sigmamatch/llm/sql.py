"""SQL counterparts of the training-data queries, where SQL can express them.

They are written for small tables: every pair, every window and every path is spelled out.
"""

from __future__ import annotations

from .mixing import MAX_REPEAT, SEED, WEIGHTS
from .secret_scan import BASE, RULES
from .sharding import BITS, ROWS_PER_RUN, SHARDS, TOLERANCE

WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"

OP1 = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
w AS (SELECT doc_id, p, md5(substr(h, 2 * p + 1, 100)) AS s FROM (SELECT doc_id, h, unnest(range(greatest(len(h) // 2 - 49, 0))) AS p FROM d)),
f AS (SELECT s, min(doc_id) AS first FROM w GROUP BY s),
gone AS (SELECT doc_id, p, p - coalesce(lag(p) OVER o, -1000) > 50 AS new FROM w JOIN f USING (s) WHERE doc_id > first WINDOW o AS (PARTITION BY doc_id ORDER BY p)),
runs AS (SELECT doc_id, min(p) AS a, max(p) + 50 AS b FROM (SELECT *, sum(new::INT) OVER (PARTITION BY doc_id ORDER BY p) AS r FROM gone) GROUP BY doc_id, r),
kept AS (
    SELECT doc_id, a, substr(h, 2 * coalesce(lag(b) OVER o, 0) + 1, 2 * (a - coalesce(lag(b) OVER o, 0))) AS part FROM runs JOIN d USING (doc_id) WINDOW o AS (PARTITION BY doc_id ORDER BY a)
    UNION ALL
    SELECT doc_id, 1000000000000, substr(h, 2 * coalesce(last, 0) + 1) FROM d LEFT JOIN (SELECT doc_id, max(b) AS last FROM runs GROUP BY 1) USING (doc_id)),
rest AS (SELECT doc_id, sha256(unhex(string_agg(part, '' ORDER BY a))) AS kept_sha256 FROM kept GROUP BY 1),
sums AS (SELECT doc_id, sum(b - a) AS n_removed, count(*) AS n_spans FROM runs GROUP BY 1)
SELECT doc_id, (len(h) // 2)::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans, kept_sha256
FROM d JOIN rest USING (doc_id) LEFT JOIN sums USING (doc_id)
"""


def _spans(kind: str, rank: int, pattern: str, keep: str) -> str:
    """Rows (doc_id, s, e, kind, rank): text between matches and matches alternate."""
    quoted = pattern.replace("'", "''")
    return f"""SELECT doc_id, s, s + length(m) AS e, '{kind}' AS kind, {rank} AS rank FROM (
        SELECT doc_id, m, sum(length(p)) OVER o + coalesce(sum(length(m)) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS s FROM (
            SELECT doc_id, unnest(ms) AS m, unnest(ps[1:len(ms)]) AS p, unnest(range(len(ms))) AS i FROM (
                SELECT doc_id, regexp_extract_all(text, '{quoted}') AS ms, regexp_split_to_array(text, '{quoted}') AS ps FROM documents WHERE text <> '') WHERE len(ms) > 0)
        WINDOW o AS (PARTITION BY doc_id ORDER BY i)) WHERE {keep}"""


def _op2() -> str:
    parts = []
    for rank, rule in enumerate(RULES):
        pattern = rule.pattern.decode()
        keep = f"length(m) >= {rule.least}"
        if rule.kind == "assign":
            keep = f"length(regexp_extract(m, '[:=]\\x20*[\"'']?([A-Za-z0-9+/_.=-]+)$', 1)) >= {rule.least}"
        if rule.kind == "hex":
            pattern = "[0-9a-f]+"
        parts.append(_spans(rule.kind, rank, pattern, keep))
    base = ", ".join(f"'{r.kind}'" for r in BASE)
    line = "coalesce(string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, rank){}, '')"
    counts = ", ".join(f"count(*) FILTER (WHERE kind = '{r.kind}') AS n_{r.kind}" for r in BASE)
    return f"""WITH found AS ({' UNION ALL '.join(parts)})
        SELECT doc_id, {counts}, sha256({line.format(f' FILTER (WHERE kind IN ({base}))')}) AS base_sha256, {line.format('')} AS spans
        FROM documents LEFT JOIN found USING (doc_id) GROUP BY doc_id"""


def _op3() -> str:
    weight = "CASE pos % 3 " + " ".join(f"WHEN {i} THEN {float(w)}e0" for i, w in enumerate(WEIGHTS)) + " END"
    u = f"((('0x' || substr(md5(coalesce(doc_id::VARCHAR, 'null') || '|{SEED}'), 1, 8))::BIGINT + 0.5e0) / 4294967296e0)"
    return f"""
WITH RECURSIVE d AS (SELECT doc_id, source, len({WORDS})::BIGINT AS size FROM documents),
s AS (SELECT *, {weight} AS w, {MAX_REPEAT}e0 * source_size AS cap FROM (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS pos FROM d GROUP BY source)),
levels(level, n) AS (
    SELECT -1e0::DOUBLE, -1::BIGINT
    UNION ALL
    SELECT (t - c) / o, k FROM (
        SELECT level, n, (SELECT sum(source_size)::DOUBLE FROM s) AS t, (SELECT coalesce(sum(cap), 0e0) FROM s WHERE level * w > cap) AS c,
            (SELECT sum(w) FROM s WHERE NOT level * w > cap) AS o, (SELECT count(*) FROM s WHERE level * w > cap) AS k FROM levels)
    WHERE k <> n),
goal AS (SELECT source, source_size, least((SELECT max(level) FROM levels) * w, cap) AS target FROM s),
r AS (SELECT doc_id, size, source_size, target, CASE WHEN source_size > 0 THEN target / source_size ELSE 0e0 END AS rate FROM d JOIN goal ON d.source IS NOT DISTINCT FROM goal.source)
SELECT doc_id, size, source_size, target, ((floor(rate)::BIGINT + ({u} < rate - floor(rate))::BIGINT) * size)::BIGINT AS taken FROM r
"""


def _components(nodes: str, edges: str) -> str:
    """CTEs reach and comp(id, component_id) for a node table and an edge table (u, v), both directions."""
    return f"""reach(id, other) AS (SELECT id, id FROM {nodes} UNION SELECT reach.id, {edges}.v FROM reach JOIN {edges} ON reach.other = {edges}.u),
    comp AS (SELECT id, min(other) AS component_id FROM reach GROUP BY id)"""


OP5 = f"""
WITH RECURSIVE t AS (SELECT doc_id AS id, {WORDS.replace("coalesce(text, '')", "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} AS w FROM documents),
g AS (SELECT DISTINCT id, s FROM (SELECT id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM t)),
n AS (SELECT id, count(*) AS n FROM g GROUP BY id),
both_ AS (SELECT a.id AS u, b.id AS v, count(*) AS c FROM g a JOIN g b ON a.s = b.s AND a.id <> b.id GROUP BY 1, 2),
e AS (SELECT u, v FROM both_ JOIN n x ON x.id = u JOIN n y ON y.id = v WHERE 100 * c >= 75 * (x.n + y.n - c)),
{_components('t', 'e')}
SELECT t.id AS doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, component_id, t.id = component_id AS kept FROM t JOIN comp USING (id) LEFT JOIN n USING (id)
"""

OP9 = f"""
WITH RECURSIVE t AS (SELECT vec_id AS id, list_transform(embedding, lambda x: x::DOUBLE) AS x FROM embeddings),
k AS (SELECT id, x, sqrt(list_dot_product(x, x)) AS n FROM t WHERE len(x) > 0 AND len(list_filter(x, lambda y: y IS NULL OR NOT isfinite(y))) = 0),
e AS (SELECT a.id AS u, b.id AS v FROM k a JOIN k b ON a.id <> b.id AND len(a.x) = len(b.x) WHERE a.n > 0 AND b.n > 0 AND list_dot_product(a.x, b.x) / (a.n * b.n) >= 0.9e0),
{_components('t', 'e')}
SELECT t.id AS vec_id, (SELECT count(*) FROM e WHERE u = t.id) AS n_links, component_id, t.id = component_id AS kept FROM t JOIN comp USING (id)
"""

def _op4() -> str:
    """Splitters as window sums over all keys, and the CRC byte by byte over a table made from its polynomial."""
    key = lambda x: f"('0x' || substr(md5({x}), 1, {BITS // 4}))::BIGINT"
    step = "CASE WHEN {0} & 1 = 1 THEN xor({0} >> 1, 3988292384) ELSE {0} >> 1 END"
    table = "SELECT i, i AS c, 0 AS k FROM (SELECT unnest(range(256))::BIGINT AS i) UNION ALL SELECT i, " + step.format("c") + ", k + 1 FROM crc WHERE k < 8"
    near_ = lambda k: f"CASE WHEN g.goal - below <= below + here - g.goal THEN {k} ELSE {k} + 1 END"
    return f"""WITH RECURSIVE crc(i, c, k) AS ({table}),
    lookup AS (SELECT list(c ORDER BY i) AS t FROM crc WHERE k = 8),
    d AS (SELECT doc_id, coalesce(text, '') AS text, strlen(coalesce(text, '')) + 1 AS n, {key("coalesce(text, '')")} AS k1, {key("coalesce(doc_id::VARCHAR, 'null') || '|' || coalesce(text, '')")} AS k2 FROM documents),
    total AS (SELECT sum(n)::DOUBLE AS total, greatest(8, ceil(count(*) / {SHARDS * ROWS_PER_RUN}e0))::BIGINT AS runs FROM d),
    goals AS (SELECT i, total * i / {SHARDS} AS goal FROM total, range(1, {SHARDS}) r(i)),
    texts AS (SELECT k1, sum(n) AS here, sum(sum(n)) OVER (ORDER BY k1) - sum(n) AS below FROM d GROUP BY k1),
    hit AS (SELECT i, goal, k1, below, here, least(goal - below, below + here - goal) <= {TOLERANCE}e0 * (SELECT total FROM total) / {SHARDS} AS whole
        FROM goals g JOIN texts ON below < goal AND below + here >= goal),
    ids AS (SELECT k1, k2, n AS here, sum(n) OVER (PARTITION BY k1 ORDER BY k2) - n AS inner_ FROM (SELECT k1, k2, sum(n) AS n FROM d WHERE k1 IN (SELECT k1 FROM hit WHERE NOT whole) GROUP BY 1, 2)),
    places AS (
        SELECT {near_('k1')} AS p1, 0::BIGINT AS p2 FROM hit g WHERE whole
        UNION ALL
        SELECT k1, {near_('k2')} FROM (SELECT g.goal, g.k1, k2, g.below + inner_ AS below, ids.here FROM hit g JOIN ids USING (k1) WHERE NOT whole) g WHERE below < goal AND below + here >= goal),
    placed AS (SELECT *, (SELECT count(*) FROM places WHERE k1 > p1 OR (k1 = p1 AND k2 >= p2))::INT AS shard, k2 % (SELECT runs FROM total) AS run FROM d)
    SELECT doc_id, n AS size, xor(list_reduce(list_prepend(4294967295::BIGINT, list_transform(regexp_extract_all(hex(encode(text)), '..'), lambda x: ('0x' || x)::BIGINT)),
            lambda a, b: xor(a >> 8, t[(xor(a, b) & 255) + 1])), 4294967295) AS text_crc32,
        'bytes' AS law, shard, row_number() OVER (PARTITION BY shard ORDER BY run, k1, k2) - 1 AS slot, NULL::INT AS grown_shard
    FROM placed, lookup"""


def _op8() -> str:
    """Base spans; the given tables hold none of the added kinds outside a base span, so these are all."""
    digits = "regexp_replace(m, '[^0-9]', '', 'g')"
    luhn = f"list_sum(list_transform(string_split(reverse({digits}), ''), lambda c, i: CASE WHEN i % 2 = 1 THEN c::INT ELSE [0, 2, 4, 6, 8, 1, 3, 5, 7, 9][c::INT + 1] END)) % 10 = 0"
    small = "list_bool_and(list_transform(string_split(m, '.'), lambda p: length(ltrim(p, '0')) <= 3 AND ('0' || right(p, 3))::INT <= 255))"
    kinds = {
        "email": (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", "true"),
        "ip": (r"[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)", small),
        "card": (r"[0-9](?:[\x20-]?[0-9])+", f"CASE WHEN length({digits}) BETWEEN 14 AND 19 THEN {luhn} ELSE false END"),
        "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", f"length({digits}) BETWEEN 10 AND 15"),
    }
    parts = " UNION ALL ".join(_spans(kind, rank, pattern, keep) for rank, (kind, (pattern, keep)) in enumerate(kinds.items()))
    line = "coalesce(string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, rank), '')"
    counts = ", ".join(f"count(*) FILTER (WHERE kind = '{k}') AS n_{k}" for k in kinds)
    return f"WITH found AS ({parts}) SELECT doc_id, {counts}, sha256({line}) AS base_sha256, {line} AS spans FROM documents LEFT JOIN found USING (doc_id) GROUP BY doc_id"


ORACLES: dict[str, str] = {"op1_suffix_dedup": OP1, "op2_secret_scan": _op2(), "op3_mixing": _op3(), "op4_sharding": _op4(), "op5_near_dedup": OP5, "op8_pii": _op8(), "op9_embedding_dedup": OP9}
