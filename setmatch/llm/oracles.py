"""DuckDB SQL for the rows of those operators that SQL can express, over whole tables and texts."""

from __future__ import annotations

from .common import K1, K2

WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"


def _hash(left: str, right: str) -> str:
    """The 64-bit hash of an ordered pair, as :func:`common.pair_hash` makes it."""
    whole = "18446744073709551616::UHUGEINT"
    first = f"((({left})::UHUGEINT * {int(K1)}::UHUGEINT + ({right})::UHUGEINT) % {whole})::UBIGINT"
    second = f"((xor({first}, {first} >> 32)::UHUGEINT * {int(K2)}::UHUGEINT) % {whole})::UBIGINT"
    return f"xor({second}, {second} >> 29)"


QUALITY_RULES = rf"""WITH d AS MATERIALIZED (SELECT doc_id, coalesce(text, '') AS text, {WORDS} AS w FROM documents),
words AS MATERIALIZED (SELECT doc_id, i, w[i] AS word, CASE WHEN i <= len(w) - 2 THEN [w[i], w[i + 1], w[i + 2]] END AS three, CASE WHEN i < len(w) THEN w[i + 1] END AS after FROM (SELECT doc_id, w, unnest(range(1, len(w) + 1)) AS i FROM d)),
h AS MATERIALIZED (SELECT word, ('0x' || substr(md5(word), 1, 16))::UBIGINT AS h FROM (SELECT DISTINCT word FROM words)),
bigrams AS MATERIALIZED (SELECT word, after, {_hash("a.h", "b.h")} >> 48 AS bucket FROM (SELECT DISTINCT word, after FROM words WHERE after IS NOT NULL) p JOIN h a USING (word) JOIN h b ON b.word = p.after),
unigrams AS MATERIALIZED (SELECT word, {_hash("h", "h")} >> 48 AS bucket FROM h),
g AS MATERIALIZED (SELECT doc_id, bucket FROM words JOIN unigrams USING (word) UNION ALL SELECT doc_id, bucket FROM words JOIN bigrams USING (word, after)),
trusted AS (SELECT DISTINCT doc_id FROM labels WHERE quality = 1 AND doc_id IS NOT NULL),
c AS (SELECT bucket, count(*) AS raw, count(t.doc_id) AS target FROM g LEFT JOIN trusted t ON t.doc_id = g.doc_id GROUP BY bucket),
n AS (SELECT sum(raw) AS raw, sum(target) AS target FROM c),
r AS MATERIALIZED (SELECT bucket, CASE WHEN n.target = 0 THEN 0 ELSE ln((c.target + base * 65536) / (n.target + 65536)) - ln(base) END AS ratio FROM (SELECT c.*, (c.raw + 1) / CAST(n.raw + 65536 AS DOUBLE) AS base FROM c, n) c, n),
s AS (SELECT doc_id, avg(ratio) AS score FROM g JOIN r USING (bucket) GROUP BY doc_id),
again AS (SELECT doc_id, three FROM words WHERE three IS NOT NULL GROUP BY 1, 2 HAVING count(*) > 1),
rep AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM words JOIN again USING (doc_id, three), (SELECT unnest(range(3)) AS k) GROUP BY doc_id),
m AS (SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(list_sum(list_transform(w, lambda x: length(x))), 0) AS BIGINT) AS word_chars, CAST(length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls, coalesce(rep.n, 0) AS n_repeat_words, coalesce(score, 0) AS score FROM d LEFT JOIN rep USING (doc_id) LEFT JOIN s USING (doc_id))
SELECT doc_id, n_words, word_chars, n_symbols, CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines, n_repeat_words, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed, NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND score >= -0.08 AS kept, round(score, 9) AS score FROM m"""

LINE_DEDUP = """WITH l AS MATERIALIZED (SELECT doc_id, text, ls, list_filter(range(1, len(ls) + 1), lambda i: trim(ls[i]) <> '') AS wd FROM (SELECT doc_id, coalesce(text, '') AS text, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents)),
c AS MATERIALIZED (SELECT doc_id, k, wd[k] AS a, wd[k + 1] AS b, array_to_string(ls[wd[k]:wd[k + 1]], chr(10)) AS chunk FROM (SELECT doc_id, ls, wd, unnest(range(1, len(wd))) AS k FROM l)),
g AS MATERIALIZED (SELECT doc_id, a, b FROM (SELECT *, row_number() OVER (PARTITION BY chunk ORDER BY doc_id, k) AS r FROM c) WHERE r > 1),
lost AS (SELECT doc_id, list(DISTINCT line) AS gone, count(DISTINCT line) AS n FROM (SELECT doc_id, unnest(range(a, b + 1)) AS line FROM g) GROUP BY doc_id),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id)
SELECT doc_id, CAST(len(ls) AS BIGINT) AS n_lines, CAST(greatest(len(wd) - 1, 0) AS BIGINT) AS n_chunks, coalesce(n.n, 0) AS n_removed, coalesce(lost.n, 0) AS n_removed_lines, sha256(CASE WHEN lost.n IS NULL THEN text ELSE coalesce(array_to_string(list_transform(list_filter(range(1, len(ls) + 1), lambda i: NOT list_contains(gone, i)), lambda i: ls[i]), chr(10)), '') END) AS kept_sha256 FROM l LEFT JOIN n USING (doc_id) LEFT JOIN lost USING (doc_id)"""

SUFFIX_DEDUP = """WITH d AS MATERIALIZED (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
w AS MATERIALIZED (SELECT doc_id, i, md5(substr(h, 2 * i + 1, 400)) AS s FROM (SELECT doc_id, h, unnest(range(0, greatest(length(h) // 2 - 199, 0))) AS i FROM d)),
hit AS MATERIALIZED (SELECT doc_id, i FROM w JOIN (SELECT s FROM w GROUP BY s HAVING count(*) > 1) USING (s)),
spans AS MATERIALIZED (SELECT doc_id, min(i) AS a, max(i) + 200 AS b FROM (SELECT doc_id, i, sum(new) OVER (PARTITION BY doc_id ORDER BY i) AS run FROM (SELECT doc_id, i, CASE WHEN i <= lag(i) OVER (PARTITION BY doc_id ORDER BY i) + 200 THEN 0 ELSE 1 END AS new FROM hit)) GROUP BY doc_id, run),
between_spans AS (SELECT doc_id, a, b, lag(b, 1, 0) OVER (PARTITION BY doc_id ORDER BY a) AS before, lead(a) OVER (PARTITION BY doc_id ORDER BY a) AS after FROM spans),
kept AS (SELECT doc_id, count(*) AS n_spans, sum(b - a) AS gone, string_agg(substr(h, 2 * before + 1, 2 * (a - before)), '' ORDER BY a) || max(CASE WHEN after IS NULL THEN substr(h, 2 * b + 1) ELSE '' END) AS h FROM between_spans JOIN d USING (doc_id) GROUP BY doc_id)
SELECT d.doc_id, CAST(length(d.h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(coalesce(kept.h, d.h))) AS kept_sha256 FROM d LEFT JOIN kept USING (doc_id)"""

RLZ_DEDUP = f"""WITH d AS MATERIALIZED (SELECT doc_id, {WORDS} AS w FROM documents),
win AS MATERIALIZED (SELECT doc_id, i, array_to_string(w[i:i + 19], ' ') AS s FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 18, 1))) AS i FROM d)),
hit AS (SELECT doc_id, i FROM (SELECT doc_id, i, row_number() OVER (PARTITION BY s ORDER BY doc_id, i) AS r FROM win) WHERE r > 1),
lost AS MATERIALIZED (SELECT doc_id, list(DISTINCT i + k) AS gone FROM hit, (SELECT unnest(range(20)) AS k) GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(len(gone), 0) AS BIGINT) AS n_removed, sha256(coalesce(array_to_string(CASE WHEN gone IS NULL THEN w ELSE list_transform(list_filter(range(1, len(w) + 1), lambda i: NOT list_contains(gone, i)), lambda i: w[i]) END, ' '), '')) AS kept_sha256 FROM d LEFT JOIN lost USING (doc_id)"""

NEAR_GROUPS = """WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, CASE WHEN len(w) < 2 THEN w ELSE [w[i], w[i + 1]] END AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w), 2))) AS i FROM d WHERE len(w) > 0)),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
e AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id JOIN n x ON x.doc_id = a.doc_id JOIN n y ON y.doc_id = b.doc_id WHERE 100 * least(x.n, y.n) >= 80 * greatest(x.n, y.n) GROUP BY a.doc_id, b.doc_id HAVING 100 * count(*) >= 80 * (any_value(x.n) + any_value(y.n) - count(*))),
reach AS (SELECT doc_id AS id, doc_id AS top FROM n UNION SELECT e.b, reach.top FROM reach JOIN e ON e.a = reach.id WHERE reach.top < e.b)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(m.top, d.doc_id) AS component_id, coalesce(m.top, d.doc_id) = d.doc_id AS kept FROM d LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT id, min(top) AS top FROM reach GROUP BY id) m ON m.id = d.doc_id"""

ORACLES = {
    "op2_quality_rules": QUALITY_RULES,
    "op6_line_dedup": LINE_DEDUP,
    "op7_suffix_dedup": SUFFIX_DEDUP,
    "op9_minhash_dedup": NEAR_GROUPS,
    "op10_rlz_dedup": RLZ_DEDUP,
}
