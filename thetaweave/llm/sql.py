"""DuckDB twins of the queries that SQL can express."""

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
ALNUM = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
BLANK = r"[^\x20\x09-\x0D]+"

OP1 = rf"""
WITH dw AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{ALNUM}') AS w FROM documents),
bw AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{ALNUM}') AS w FROM benchmark),
runs AS (SELECT DISTINCT item_id, least(len(w), 10) AS k, array_to_string(w[i:i + least(len(w), 10) - 1], ' ') AS run
  FROM bw, unnest(generate_series(1, greatest(len(w) - 9, 1))) AS g(i) WHERE len(w) > 0),
lens AS (SELECT DISTINCT k FROM runs),
cand AS (SELECT doc_id, i, k, array_to_string(w[i:i + k - 1], ' ') AS run FROM dw, lens, unnest(generate_series(1, len(w) - k + 1)) AS g(i) WHERE len(w) >= k),
hit AS (SELECT doc_id, i, c.k, item_id FROM cand c JOIN runs r ON c.k = r.k AND c.run = r.run),
places AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM hit, unnest(generate_series(i, i + k - 1)) AS g(p) GROUP BY doc_id),
ids AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS ids FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS s FROM hit) GROUP BY doc_id)
SELECT dw.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN places USING (doc_id) LEFT JOIN ids USING (doc_id)
"""

OP4 = rf"""
WITH RECURSIVE dw AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{BLANK}') AS w FROM documents),
sh AS (SELECT DISTINCT doc_id, hash(array_to_string(w[i:i + 4], ' ')) AS s FROM dw, unnest(generate_series(1, greatest(len(w) - 4, 1))) AS g(i) WHERE len(w) > 0),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
inter AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT x, y FROM inter JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * c >= 80 * (nx.n + ny.n - c)),
reach AS (SELECT x AS v, y AS u FROM link UNION SELECT y, x FROM link UNION SELECT r.v, l.u FROM reach r JOIN (SELECT x AS t, y AS u FROM link UNION ALL SELECT y, x FROM link) l ON r.u = l.t)
SELECT doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, least(doc_id, coalesce(m, doc_id)) AS component_id
FROM dw LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT v AS doc_id, min(u) AS m FROM reach GROUP BY v) USING (doc_id)
"""

OP6 = rf"""
WITH dw AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(coalesce(text, ''), '{BLANK}') AS w FROM documents),
win AS (SELECT r, doc_id, i, array_to_string(w[i:i + 12], ' ') AS s FROM dw, unnest(generate_series(1, len(w) - 12)) AS g(i) WHERE len(w) >= 13),
first AS (SELECT s, min(doc_id) AS d FROM win GROUP BY s),
gone AS (SELECT DISTINCT r, p FROM win JOIN first USING (s), unnest(generate_series(i, i + 12)) AS g(p) WHERE d < doc_id),
lost AS (SELECT r, count(*) AS n FROM gone GROUP BY r),
kept AS (SELECT r, string_agg(w[p], ' ' ORDER BY p) AS t FROM (SELECT r, w, unnest(generate_series(1, len(w))) AS p FROM dw) AS x ANTI JOIN gone USING (r, p) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM dw LEFT JOIN lost USING (r) LEFT JOIN kept USING (r)
"""

OP5 = """
WITH dx AS (SELECT row_number() OVER () AS r, doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
lists AS (SELECT r, list_transform(generate_series(1, length(h) // 2 - 399), lambda i: hash(substr(h, 2 * i - 1, 800))) AS l FROM dx WHERE length(h) >= 800),
win AS MATERIALIZED (SELECT r, unnest(l) AS s, generate_subscripts(l, 1) AS i FROM lists),
again AS (SELECT s FROM win GROUP BY s HAVING count(*) > 1),
starts AS (SELECT r, i, CASE WHEN i <= lag(i) OVER (PARTITION BY r ORDER BY i) + 400 THEN 0 ELSE 1 END AS new FROM win SEMI JOIN again USING (s)),
spans AS (SELECT r, min(i) AS lo, max(i) + 400 AS hi FROM (SELECT r, i, sum(new) OVER (PARTITION BY r ORDER BY i) AS g FROM starts) GROUP BY r, g),
gaps AS (SELECT r, lo, hi, coalesce(lag(hi) OVER (PARTITION BY r ORDER BY lo), 1) AS frm FROM spans),
cut AS (SELECT r, count(*) AS n_spans, sum(hi - lo) AS n_removed, max(hi) AS last, string_agg(substr(h, 2 * frm - 1, 2 * (lo - frm)), '' ORDER BY lo) AS kept FROM gaps JOIN dx USING (r) GROUP BY r)
SELECT doc_id, CAST(length(h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans,
  sha256(unhex(CASE WHEN last IS NULL THEN h ELSE kept || substr(h, 2 * last - 1) END)) AS kept_sha256
FROM dx LEFT JOIN cut USING (r)
"""



# ---- checksums: the polynomial's rule in pieces of PIECE bytes, joined by what PIECE zero bytes do to a state ----

POLY, FULL, PIECE = 0xEDB88320, 0xFFFFFFFF, 256


def shifted(state: int, bits: int) -> int:
    for _ in range(bits):
        state = state >> 1 ^ (POLY if state & 1 else 0)
    return state


def linear(state: str, bits: int, by: int, rest: str) -> str:
    """rest, and what each of the low `bits` bits of a state gives after `by` steps, added up."""
    for k in range(bits):
        rest = f"xor({rest}, (({state} >> {k}) & 1) * {shifted(1 << k, by)}::UBIGINT)"
    return rest


STEP = linear("xor(c, x)", 8, 8, "c >> 8")
PASS = linear("c", 32, 8 * PIECE, "x")
DIGIT = "strpos('0123456789ABCDEF', x[{at}])"
BYTE = f"CAST(({DIGIT.format(at=1)} - 1) * 16 + {DIGIT.format(at=2)} - 1 AS UBIGINT)"


def crc(rows: str, out: str) -> str:
    """CTEs that give `out`(r, crc) for `rows`(r, h): h is the text's bytes in hexadecimal digits."""
    return f"""{out}_cut AS (SELECT r, list_transform(regexp_extract_all(h, '..'), lambda x: {BYTE}) AS b, length(h) // 2 AS n, (length(h) // 2) % {PIECE} AS lead FROM {rows}),
{out}_at AS (SELECT r, b, lead, unnest(generate_series(0, (n - lead) // {PIECE})) AS j FROM {out}_cut),
{out}_part AS (SELECT r, j, list_reduce(list_prepend(CASE WHEN j = 0 THEN {FULL}::UBIGINT ELSE 0::UBIGINT END, b[CASE WHEN j = 0 THEN 1 ELSE lead + (j - 1) * {PIECE} + 1 END : lead + j * {PIECE}]), lambda c, x: {STEP}) AS s FROM {out}_at),
{out} AS (SELECT r, CAST(xor(list_reduce(list(s ORDER BY j), lambda c, x: {PASS}), {FULL}::UBIGINT) AS BIGINT) AS crc FROM {out}_part GROUP BY r)"""


OP10 = f"""
WITH dx AS (SELECT row_number() OVER () AS r, doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents), {crc('dx', 'sums')},
sized AS (SELECT r, doc_id, CAST(length(h) // 2 + 1 AS BIGINT) AS size FROM dx),
placed AS (SELECT *, sum(size) OVER (ORDER BY doc_id, r) - size AS before, sum(size) OVER () AS total FROM sized),
cut AS (SELECT r, doc_id, size, CAST(least((before * 2 + size) * 16 // (2 * total), 15) AS INTEGER) AS shard FROM placed)
SELECT doc_id, size, crc AS text_crc32, 'bytes' AS law, shard, row_number() OVER (PARTITION BY shard ORDER BY doc_id, r) - 1 AS slot, CAST(NULL AS INTEGER) AS grown_shard
FROM cut JOIN sums USING (r)
"""

OP9 = rf"""
WITH dw AS (SELECT row_number() OVER () AS r, doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '{BLANK}')), 0) AS BIGINT) AS size FROM documents),
src AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS nth FROM dw GROUP BY source),
weighed AS (SELECT *, ([3, 1, 2])[nth % 3 + 1] AS w, 1.5::DOUBLE * sum(source_size) OVER () AS total FROM src),
-- Sources that fill first stand first; the level is that of the fewest full ones whose rest stays under its bound.
ordered AS (SELECT *, coalesce(sum(2 * source_size) OVER o, 0) AS full_before, sum(w) OVER () - coalesce(sum(w) OVER o, 0) AS w_rest
  FROM weighed WINDOW o AS (ORDER BY 2.0 * source_size / w, nth ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
level AS (SELECT total - full_before AS rest, w_rest FROM ordered WHERE CAST(total - full_before AS DOUBLE) * w / w_rest <= 2 * source_size ORDER BY full_before, w_rest DESC LIMIT 1),
goal AS (SELECT source, source_size, nth, least(coalesce((SELECT CAST(rest AS DOUBLE) * w / w_rest FROM level), 2.0 * source_size), 2.0 * source_size) AS target FROM ordered),
placed AS (SELECT dw.*, source_size, target, nth, CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END AS rate,
  row_number() OVER (PARTITION BY nth ORDER BY size, doc_id, r) - 1 AS before FROM dw JOIN goal ON dw.source IS NOT DISTINCT FROM goal.source),
tries AS (SELECT placed.*, j, CAST((7 * 1103515245::BIGINT + nth * 69069 + j * 12820163 + 40503) * 48271 % 2147483647 AS DOUBLE) / 2147483647 AS u FROM placed, unnest(generate_series(0, 15)) AS g(j)),
taken AS (SELECT *, size * (CAST(floor((before + 1) * rate + u) AS BIGINT) - CAST(floor(before * rate + u) AS BIGINT)) AS taken FROM tries),
miss AS (SELECT nth, j, abs(sum(taken) - any_value(target)) AS m FROM taken GROUP BY nth, j),
best AS (SELECT nth, min(j) AS j FROM miss WHERE m = (SELECT min(m) FROM miss x WHERE x.nth = miss.nth) GROUP BY nth)
SELECT doc_id, size, source_size, target, CAST(taken AS BIGINT) AS taken FROM taken JOIN best USING (nth, j)
"""

ORACLES = {"op9_systematic_mix": OP9, "op10_byte_shards": OP10, "op5_suffix_array": OP5, "op6_debruijn": OP6, "op4_tile_join": OP4, "op1_winnowing": OP1}
