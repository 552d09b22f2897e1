"""Queries of the operators in this subpackage, one for each, and their SQL where SQL can express them.

Without SQL: op4 (checksums of texts), op5 and op8 (binary formats), op6 and op10 (learned models), op9 (an encoder).  Their
tests hold them against brute force, exact round trips and held-out accuracy.
"""

from __future__ import annotations

from .cosine import op7_cosine
from .langid import op10_langid
from .linededup import op3_linededup
from .minhash import op2_minhash
from .mixing import op1_mixing
from .sentencepiece import op9_sentencepiece
from .sharding import op4_sharding
from .telephony import op5_telephony
from .tokenbin import op8_token_binary
from .toxicity import op6_toxicity

QUERIES = {
    "op1_mixing": op1_mixing,
    "op2_minhash": op2_minhash,
    "op3_linededup": op3_linededup,
    "op4_sharding": op4_sharding,
    "op5_telephony": op5_telephony,
    "op6_toxicity": op6_toxicity,
    "op7_cosine": op7_cosine,
    "op8_token_binary": op8_token_binary,
    "op9_sentencepiece": op9_sentencepiece,
    "op10_langid": op10_langid,
}

_WORDS = r"regexp_extract_all({x}, '[^\x20\x09-\x0D]+')"

_OP1 = f"""
WITH d AS (SELECT doc_id, source, coalesce(len({_WORDS.format(x='text')}), 0) AS size, md5('42:' || coalesce(CAST(doc_id AS VARCHAR), '')) AS h FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, [5, 2, 1][CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS INT)] AS weight, 3 * source_size AS cap FROM s),
o AS (SELECT *, (SELECT CAST(sum(source_size) AS BIGINT) FROM s) - coalesce(sum(cap) OVER before, 0) AS remaining, (SELECT sum(weight) FROM w) - coalesce(sum(weight) OVER before, 0) AS open_weight,
      cap / weight AS ratio FROM w WINDOW before AS (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
lead AS (SELECT remaining AS l, open_weight AS ow, ratio AS r FROM o WHERE remaining * weight < cap * open_weight ORDER BY ratio, source NULLS LAST LIMIT 1),
t AS (SELECT source, source_size, CAST(CASE WHEN l IS NOT NULL AND ratio >= r THEN least(CAST(weight * l AS BIGINT) / CAST(ow AS BIGINT), CAST(cap AS DOUBLE)) ELSE cap END AS DOUBLE) AS target FROM o LEFT JOIN lead ON true),
p AS (SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS whole FROM t),
x AS (SELECT d.*, p.source_size, p.target, p.whole, p.target - p.whole * p.source_size AS rest, d.size > p.source_size * 0.01::DOUBLE AS giant FROM d JOIN p ON d.source IS NOT DISTINCT FROM p.source),
g AS (SELECT *, sum(size) OVER (PARTITION BY source ORDER BY h, doc_id, size ROWS UNBOUNDED PRECEDING) - size / 2.0::DOUBLE <= sum(size) OVER (PARTITION BY source) * rest / source_size AS picked FROM x WHERE giant),
gs AS (SELECT source, CAST(sum(CASE WHEN picked THEN size ELSE 0 END) AS BIGINT) AS taken FROM g GROUP BY source),
f AS (SELECT x.*, sum(CASE WHEN giant THEN 0 ELSE size END) OVER (PARTITION BY source ORDER BY h, doc_id, size ROWS UNBOUNDED PRECEDING) AS upto FROM x),
m AS (SELECT f.doc_id, f.size, f.source_size, f.target, f.whole + CASE WHEN f.rest <= 0 THEN 0 WHEN f.giant THEN (CASE WHEN g.picked THEN 1 ELSE 0 END)
      WHEN f.upto - f.size / 2.0::DOUBLE <= f.rest - coalesce(gs.taken, 0) THEN 1 ELSE 0 END AS repeats
      FROM f LEFT JOIN gs ON f.source IS NOT DISTINCT FROM gs.source LEFT JOIN g ON f.giant AND g.doc_id = f.doc_id)
SELECT doc_id, CAST(size AS BIGINT) AS size, source_size, target, CAST(repeats * size AS BIGINT) AS taken, CAST(repeats AS BIGINT) AS repeats FROM m"""


def _components(nodes: str, links: str) -> str:
    """Smallest node that each one reaches: rounds of taking the smallest among the neighbours', until none falls."""
    return f"""reach AS (SELECT a, b FROM {links} UNION SELECT reach.a, l.b FROM reach JOIN {links} l ON l.a = reach.b),
comp AS (SELECT n.id, least(n.id, coalesce(min(r.b), n.id)) AS component FROM {nodes} n LEFT JOIN reach r ON r.a = n.id GROUP BY n.id)"""


_OP2 = f"""
WITH RECURSIVE w AS (SELECT doc_id, {_WORDS.format(x="translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} AS w FROM documents),
sh AS (SELECT doc_id, unnest(list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 4 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i:i + 3], ' ')) END)) AS s FROM w),
n AS (SELECT w.doc_id AS id, count(s) AS n FROM w LEFT JOIN sh ON sh.doc_id = w.doc_id GROUP BY w.doc_id),
c AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM c JOIN n x ON x.id = a JOIN n y ON y.id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
{_components('n', 'l')}
SELECT n.id AS doc_id, n.n AS n_shingles, component AS component_id, n.id = component AS kept FROM n JOIN comp USING (id)"""

_OP3 = r"""
WITH l AS (SELECT doc_id, unnest(range(len(string_split(text, chr(10))))) AS no, unnest(string_split(text, chr(10))) AS line FROM documents WHERE text IS NOT NULL),
t AS (SELECT doc_id, no, line, list_sort(list_distinct(list_filter(regexp_split_to_array(lower(line), '[\x09-\x0D\x20]+'), lambda w: w <> ''))) AS s FROM l),
c AS (SELECT s, min((doc_id, no)) AS first, len(s) AS n FROM t WHERE len(s) > 0 GROUP BY s),
k AS (SELECT row_number() OVER (ORDER BY first) AS id, * FROM c),
w AS (SELECT id, n, unnest(s) AS w FROM k),
p AS (SELECT a.id AS a, b.id AS b, count(*) AS common, any_value(a.n) AS n, any_value(b.n) AS m FROM w a JOIN w b ON a.w = b.w AND a.id < b.id AND 80 * greatest(a.n, b.n) <= 100 * least(a.n, b.n) GROUP BY a.id, b.id),
late AS (SELECT DISTINCT b AS id FROM p WHERE 100 * common >= 80 * (n + m - common)),
g AS (SELECT t.doc_id, t.no, t.line, len(t.s) > 0 AND (k.first <> (t.doc_id, t.no) OR k.id IN (SELECT id FROM late)) AS gone FROM t LEFT JOIN k ON k.s = t.s)
SELECT d.doc_id, count(CASE WHEN gone THEN 1 END) AS removed_lines, CAST(octet_length(encode(CASE WHEN d.text IS NULL THEN NULL ELSE coalesce(string_agg(line, chr(10) ORDER BY no) FILTER (NOT gone), '') END)) AS BIGINT) AS bytes_left,
  md5(CASE WHEN d.text IS NULL THEN NULL ELSE coalesce(string_agg(line, chr(10) ORDER BY no) FILTER (NOT gone), '') END) AS text_md5 FROM documents d LEFT JOIN g ON g.doc_id = d.doc_id GROUP BY d.doc_id, d.text"""

_OP7 = f"""
WITH RECURSIVE v AS (SELECT vec_id AS id, label, CAST(embedding AS DOUBLE[]) AS x FROM embeddings),
u AS (SELECT id, label, x, sqrt(list_dot_product(x, x)) AS n FROM v WHERE label IS NOT NULL AND x IS NOT NULL AND len(list_filter(x, lambda z: z IS NULL OR NOT isfinite(z))) = 0 AND list_dot_product(x, x) > 0),
l AS (SELECT a.id AS a, b.id AS b FROM u a JOIN u b ON a.label = b.label AND a.id <> b.id AND len(a.x) = len(b.x) WHERE list_dot_product(a.x, b.x) / (a.n * b.n) >= 0.98),
{_components('v', 'l')},
d AS (SELECT a, count(*) AS c FROM l GROUP BY a)
SELECT v.id AS vec_id, coalesce(d.c, 0) AS n_links, component AS component_id, v.id = component AS kept FROM v JOIN comp USING (id) LEFT JOIN d ON d.a = v.id"""

ORACLES: dict[str, str] = {"op1_mixing": _OP1, "op2_minhash": _OP2, "op3_linededup": _OP3, "op7_cosine": _OP7}
