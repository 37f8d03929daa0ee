"""SQL forms of the operators that SQL can express; plain joins and lists, for small tables."""

from __future__ import annotations

from .near_lines import MIN_CHARS
from .quotes import MIN_WORDS

WORD = r"[^\x20\x09-\x0D]+"
LOW = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"


def _words(x: str, pattern: str = WORD) -> str:
    return f"regexp_extract_all({x}, '{pattern}')"


def quality(min_docs: int = 10, min_share: float = 0.02, least_left: float = 0.3) -> str:
    norm = f"array_to_string({_words('regexp_replace(' + LOW.format('line') + chr(44) + chr(39) + '[0-9]' + chr(39) + chr(44) + chr(39) + '0' + chr(39) + chr(44) + chr(39) + 'g' + chr(39) + ')')}, ' ')"
    return rf"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text, source, {_words("coalesce(text, '')")} AS w FROM documents),
five AS (SELECT rid, i, array_to_string(w[i:i + 4], ' ') AS g FROM (SELECT rid, w, unnest(range(1, len(w) - 3)) AS i FROM d)),
twice AS (SELECT rid, i FROM (SELECT *, count(*) OVER (PARTITION BY rid, g) AS n FROM five) WHERE n > 1),
rep AS (SELECT rid, count(DISTINCT i + j) AS n FROM twice, (SELECT unnest([0, 1, 2, 3, 4]) AS j) GROUP BY rid),
ln AS (SELECT rid, source, line, {norm} AS norm, len({_words("line")}) AS k FROM (SELECT rid, source, unnest(string_split(text, chr(10))) AS line FROM d) WHERE len({_words("line")}) > 0),
dup AS (SELECT rid, count(*) - count(DISTINCT line) AS n FROM ln GROUP BY rid),
host AS (SELECT source, count(*) AS n FROM d GROUP BY source),
bad AS (SELECT l.source, norm FROM ln l JOIN host h ON l.source IS NOT DISTINCT FROM h.source GROUP BY l.source, norm, h.n HAVING count(DISTINCT rid) >= {min_docs} AND count(DISTINCT rid) >= {min_share}::DOUBLE * h.n),
gone AS (SELECT rid, sum(k) AS n FROM ln JOIN bad ON ln.source IS NOT DISTINCT FROM bad.source AND ln.norm = bad.norm GROUP BY rid),
base AS (SELECT doc_id, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, len({_words("text", "[#*$%&|<>]")}) AS n_symbols, coalesce(dup.n, 0) AS n_dup_lines, coalesce(rep.n, 0) AS n_repeat_words, (len(w) - coalesce(gone.n, 0))::BIGINT AS n_left_words
  FROM d LEFT JOIN dup USING (rid) LEFT JOIN rep USING (rid) LEFT JOIN gone USING (rid))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed,
  NOT (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AND n_left_words >= {least_left}::DOUBLE * n_words AS kept, n_left_words FROM base
"""


def lines(least: int = MIN_CHARS) -> str:
    return rf"""
WITH l AS (SELECT doc_id, unnest(range(len(string_split(text, chr(10))))) AS no, unnest(string_split(text, chr(10))) AS line FROM documents WHERE text IS NOT NULL),
t AS (SELECT doc_id, no, line, regexp_replace({LOW.format("line")}, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g') AS x FROM l),
c AS (SELECT doc_id, no, x FROM t WHERE length(x) > 0),
e AS (SELECT x, min({{'d': doc_id, 'n': no}}) AS f FROM c GROUP BY x),
u AS (SELECT * FROM e WHERE length(x) >= {least}),
v AS (SELECT x, f, "at", hash(substr(x, 1, "at" - 1) || substr(x, "at" + 1)) AS h FROM (SELECT x, f, unnest(range(1, length(x) + 1)) AS "at" FROM u)),
p AS (SELECT a.x, b.f FROM (SELECT h, "at", min(f) AS f FROM v GROUP BY h, "at") b JOIN v a ON a.h = b.h AND a."at" = b."at"
  UNION ALL SELECT v.x, u.f FROM v JOIN u ON v.h = hash(u.x) UNION ALL SELECT u.x, v.f FROM v JOIN u ON v.h = hash(u.x)),
near AS (SELECT DISTINCT u.x FROM u JOIN p ON u.x = p.x WHERE p.f < u.f),
gone AS (SELECT DISTINCT c.doc_id, c.no FROM c JOIN e ON c.x = e.x LEFT JOIN near n ON n.x = c.x WHERE {{'d': c.doc_id, 'n': c.no}} > e.f OR n.x IS NOT NULL),
k AS (SELECT t.doc_id, count(*) AS n_lines, count(g.no) AS n_removed, sha256(coalesce(string_agg(CASE WHEN g.no IS NULL THEN line END, chr(10) ORDER BY t.no), '')) AS kept_sha256
  FROM t LEFT JOIN gone g ON t.doc_id = g.doc_id AND t.no = g.no GROUP BY t.doc_id)
SELECT d.doc_id, coalesce(n_lines, 0) AS n_lines, coalesce(n_removed, 0) AS n_removed, coalesce(kept_sha256, sha256('')) AS kept_sha256 FROM documents d LEFT JOIN k ON d.doc_id = k.doc_id
"""


def jaccard(words: int = 3, num: int = 90, den: int = 100) -> str:
    return rf"""
WITH RECURSIVE d AS (SELECT doc_id, {_words(LOW.format("coalesce(text, '')"))} AS w FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= {words} THEN list_transform(range(1, len(w) - {words} + 2), lambda i: array_to_string(w[i:i + {words} - 1], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ') || ' .'] ELSE [] END) AS g FROM d),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
e AS (SELECT a.doc_id AS a, b.doc_id AS b FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id JOIN n x ON x.doc_id = a.doc_id JOIN n y ON y.doc_id = b.doc_id GROUP BY 1, 2, x.n, y.n HAVING count(*) * {den} >= (x.n + y.n - count(*)) * {num}),
r AS (SELECT doc_id AS a, doc_id AS b FROM d UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, m.component_id FROM d LEFT JOIN n ON n.doc_id = d.doc_id JOIN (SELECT a, min(b) AS component_id FROM r GROUP BY a) m ON m.a = d.doc_id
"""


def hits(window: int = 10) -> str:
    word = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    return rf"""
WITH i AS (SELECT item_id, {_words(LOW.format("coalesce(text, '')"), word)} AS w FROM benchmark),
g AS (SELECT DISTINCT item_id, k, array_to_string(w[p:p + k - 1], ' ') AS g FROM (SELECT item_id, w, least(len(w), {window}) AS k, unnest(range(1, len(w) - least(len(w), {window}) + 2)) AS p FROM i WHERE len(w) > 0)),
d AS (SELECT doc_id, {_words(LOW.format("coalesce(text, '')"), word)} AS w FROM documents),
x AS (SELECT doc_id, p, k, array_to_string(w[p:p + k - 1], ' ') AS g FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS p FROM d, (SELECT DISTINCT k FROM g))),
m AS (SELECT DISTINCT doc_id, p, x.k, item_id FROM x JOIN g ON x.k = g.k AND x.g = g.g),
h AS (SELECT doc_id, count(DISTINCT q) AS n FROM (SELECT doc_id, unnest(range(p, p + k)) AS q FROM m) GROUP BY 1),
t AS (SELECT doc_id, count(*) AS n, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item_id FROM m WHERE item_id IS NOT NULL) GROUP BY 1)
SELECT d.doc_id, len(w) AS n_words, coalesce(h.n, 0) AS n_hit, coalesce(t.n, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(h.n, 0) > 0 AS contaminated FROM d LEFT JOIN h ON h.doc_id = d.doc_id LEFT JOIN t ON t.doc_id = d.doc_id
"""


def quotations(least: int = MIN_WORDS) -> str:
    return rf"""
WITH RECURSIVE m AS (SELECT row_number() OVER () AS rid, conv_id, turn, role, text FROM conversations),
l AS (SELECT rid, unnest(range(len(string_split(text, chr(10))))) AS no, unnest(string_split(text, chr(10))) AS line FROM m WHERE text IS NOT NULL),
k AS (SELECT rid, no, length(mark) - length(replace(mark, '>', '')) AS level, substr(line, length(mark) + 1) AS rest FROM (SELECT *, regexp_extract(line, '^[\x20\x09]*(?:>[\x20\x09]?)+') AS mark FROM l)),
r AS (SELECT *, sum(new) OVER (PARTITION BY rid ORDER BY no) AS run FROM (SELECT *, CASE WHEN lag(level) OVER (PARTITION BY rid ORDER BY no) = level THEN 0 ELSE 1 END AS new FROM k)),
p AS (SELECT rid, level, string_agg(rest, chr(10) ORDER BY no) AS x FROM r GROUP BY rid, run, level),
own AS (SELECT rid, string_agg(rest, chr(10) ORDER BY no) AS x FROM k WHERE level = 0 GROUP BY rid),
w AS (SELECT rid, level, {_words(LOW.format("y"))} AS w FROM (SELECT rid, level, unnest(list_append(string_split_regex(x, '\n[\x20\x09]*\n'), x)) AS y FROM p)),
u AS (SELECT DISTINCT rid, level, md5(array_to_string(w, ' ')) AS h FROM w WHERE len(w) >= {least}),
uu AS (SELECT conv_id, turn, level, h FROM u JOIN m USING (rid) WHERE conv_id IS NOT NULL AND turn IS NOT NULL),
q AS (SELECT conv_id, turn, h, min(level) AS level FROM uu WHERE level > 0 GROUP BY conv_id, turn, h),
o AS (SELECT DISTINCT conv_id, turn, h FROM uu WHERE level = 0),
f AS (SELECT h, min({{'c': conv_id, 't': turn}}) AS f FROM o GROUP BY h),
c AS (SELECT q.conv_id, q.turn, q.level, q.conv_id AS up_conv, max(o.turn) AS up_turn FROM q JOIN o ON o.conv_id = q.conv_id AND o.h = q.h AND o.turn < q.turn GROUP BY q.conv_id, q.turn, q.level, q.h
  UNION ALL SELECT q.conv_id, q.turn, q.level, f.f.c, f.f.t FROM q JOIN f ON f.h = q.h AND f.f.c < q.conv_id WHERE NOT EXISTS (SELECT 1 FROM o WHERE o.conv_id = q.conv_id AND o.h = q.h AND o.turn < q.turn)),
b AS (SELECT conv_id, turn, up_conv, up_turn FROM c QUALIFY row_number() OVER (PARTITION BY conv_id, turn ORDER BY level, up_conv <> conv_id, -up_turn, up_conv) = 1),
chain AS (SELECT conv_id, turn, up_conv AS r_conv, up_turn AS r_turn, 1::BIGINT AS depth FROM b
  UNION ALL SELECT chain.conv_id, chain.turn, b.up_conv, b.up_turn, depth + 1 FROM chain JOIN b ON b.conv_id = r_conv AND b.turn = r_turn),
top AS (SELECT conv_id, turn, max(depth) AS depth, arg_max({{'c': r_conv, 't': r_turn}}, depth) AS r FROM chain GROUP BY conv_id, turn)
SELECT m.conv_id, m.turn, m.role, coalesce(n.n, 0) AS n_quoted, b.up_conv, b.up_turn, coalesce(top.r.c, m.conv_id) AS root_conv, coalesce(top.r.t, m.turn) AS root_turn, coalesce(top.depth, 0) AS depth, sha256(coalesce(own.x, '')) AS text_sha256
FROM m LEFT JOIN (SELECT rid, count(*) AS n FROM u WHERE level > 0 GROUP BY rid) n USING (rid) LEFT JOIN own USING (rid)
  LEFT JOIN b ON b.conv_id = m.conv_id AND b.turn = m.turn LEFT JOIN top ON top.conv_id = m.conv_id AND top.turn = m.turn
"""
