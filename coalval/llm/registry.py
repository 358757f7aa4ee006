"""Queries of this subpackage and their SQL."""

from __future__ import annotations

from coalval.llm.bpe import op9_bpe
from coalval.llm.chat import OP6_SQL, op6_chat
from coalval.llm.decontaminate import op3_decontaminate
from coalval.llm.exact_dedup import op1_exact_dedup
from coalval.llm.language_id import op7_language_id
from coalval.llm.partenum_join import op8_partenum_join
from coalval.llm.substring_dedup import op2_substring_dedup
from coalval.llm.suffix_dedup import op10_suffix_dedup
from coalval.llm.toxicity import op5_toxicity
from coalval.llm.warc import OP4_SQL, op4_warc

QUERIES = {f.__name__: f for f in (op1_exact_dedup, op2_substring_dedup, op3_decontaminate, op4_warc, op5_toxicity, op6_chat, op7_language_id, op8_partenum_join, op9_bpe, op10_suffix_dedup)}

OP1_SQL = """
SELECT doc_id, max(doc_id) OVER same AS keep_id, count(*) OVER same AS group_size, doc_id = max(doc_id) OVER same AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW same AS (PARTITION BY coalesce(text, ''))
"""

OP2_SQL = """
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS words FROM documents),
p AS (SELECT doc_id, words, unnest(range(1, greatest(len(words) - 18, 1))) AS pos FROM w),
r AS (SELECT doc_id, pos, row_number() OVER (PARTITION BY array_to_string(words[pos:pos + 19], ' ') ORDER BY doc_id, pos) AS k FROM p),
gone AS (SELECT DISTINCT doc_id, unnest(range(pos, pos + 20)) AS i FROM r WHERE k > 1),
each AS (SELECT doc_id, unnest(words) AS word, unnest(range(1, len(words) + 1)) AS i FROM w),
k AS (SELECT e.doc_id, e.i, e.word, g.i IS NOT NULL AS cut FROM each e LEFT JOIN gone g ON e.doc_id = g.doc_id AND e.i = g.i),
a AS (SELECT doc_id, count(*) FILTER (cut) AS n_removed, coalesce(string_agg(word, ' ' ORDER BY i) FILTER (NOT cut), '') AS kept FROM k GROUP BY doc_id)
SELECT w.doc_id, CAST(len(words) AS BIGINT) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM w LEFT JOIN a USING (doc_id)
"""

_WORDS = "list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda x: x <> '')"

OP3_SQL = f"""
WITH b AS (SELECT CAST(item_id AS VARCHAR) AS item, {_WORDS} AS w FROM benchmark),
g0 AS (SELECT item, w, least(13, len(w)) AS n, unnest(range(1, len(w) - least(13, len(w)) + 2)) AS pos FROM b WHERE len(w) > 0),
g AS (SELECT DISTINCT item, n, array_to_string(w[pos:pos + n - 1], ' ') AS gram FROM g0),
d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
p AS (SELECT doc_id, n, pos, array_to_string(w[pos:pos + n - 1], ' ') AS gram FROM (SELECT doc_id, w, n, unnest(range(1, greatest(len(w) - n + 2, 1))) AS pos FROM d, (SELECT DISTINCT n FROM g))),
h AS (SELECT doc_id, pos, p.n, item FROM p JOIN g ON p.gram = g.gram AND p.n = g.n),
x AS (SELECT doc_id, count(DISTINCT i) AS n_hit FROM (SELECT doc_id, unnest(range(pos, pos + n)) AS i FROM h) GROUP BY doc_id),
y AS (SELECT doc_id, count(DISTINCT item) AS n_items, string_agg(DISTINCT item, ',' ORDER BY item) AS items FROM h GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
 coalesce(n_hit > 0 AND 20 * n_hit >= len(w), false) AS contaminated FROM d LEFT JOIN x USING (doc_id) LEFT JOIN y USING (doc_id)
"""

OP8_SQL = """
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[pos:pos + 4], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) AS pos FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
c AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS common FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT x, y FROM c JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * common >= 80 * (p.n + q.n - common)),
e AS (SELECT x, y FROM l UNION SELECT y, x FROM l),
r AS (SELECT doc_id AS x, doc_id AS y FROM w UNION SELECT r.x, e.y FROM r JOIN e ON r.y = e.x)
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, m.c AS component_id FROM w LEFT JOIN n USING (doc_id) JOIN (SELECT x, min(y) AS c FROM r GROUP BY x) m ON m.x = w.doc_id
"""

SQL = {"op1_exact_dedup": OP1_SQL, "op2_substring_dedup": OP2_SQL, "op3_decontaminate": OP3_SQL, "op4_warc": OP4_SQL, "op6_chat": OP6_SQL, "op8_partenum_join": OP8_SQL}
