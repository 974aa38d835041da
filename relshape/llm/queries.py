"""Queries of the operators and their SQL, for ``__spark_entry__``."""

from __future__ import annotations

from .ann import op7_nearest
from .bpe import op4_bpe
from .decontam import op8_decontamination
from .langid import op9_language_id
from .minhash import op1_jaccard_join
from .pii import op3_pii
from .quality import op10_quality
from .shard import op5_sharding
from .tokencount import op2_token_counts
from .toxicity import op6_toxicity

QUERIES = {
    "op1_jaccard_join": op1_jaccard_join,
    "op2_token_counts": op2_token_counts,
    "op3_pii": op3_pii,
    "op4_bpe": op4_bpe,
    "op5_sharding": op5_sharding,
    "op6_toxicity": op6_toxicity,
    "op7_nearest": op7_nearest,
    "op8_decontamination": op8_decontamination,
    "op9_language_id": op9_language_id,
    "op10_quality": op10_quality,
}

_WORDS = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

ORACLES: dict[str, str] = {
    "op8_decontamination": f"""
WITH d AS (SELECT doc_id, {_WORDS} AS ws FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item, {_WORDS} AS bw FROM benchmark),
windows AS (SELECT DISTINCT item, bw[s:s + least(len(bw), 10) - 1] AS t
            FROM (SELECT item, bw, unnest(range(1, greatest(len(bw) - 9, 1) + 1)) AS s FROM b WHERE len(bw) > 0)),
sizes AS (SELECT DISTINCT len(t) AS n FROM windows),
places AS (SELECT doc_id, n, s, ws[s:s + n - 1] AS t
           FROM (SELECT doc_id, ws, n, unnest(range(1, len(ws) - n + 2)) AS s FROM d, sizes WHERE len(ws) >= n)),
hits AS (SELECT doc_id, s, n, item FROM places JOIN windows USING (t)),
words AS (SELECT doc_id, count(DISTINCT p) AS c FROM (SELECT doc_id, unnest(range(s, s + n)) AS p FROM hits) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS c, sha256(string_agg(item, ',' ORDER BY item)) AS h FROM (SELECT DISTINCT doc_id, item FROM hits) GROUP BY doc_id),
pos AS (SELECT doc_id, unnest(ws) AS w, unnest(range(len(ws))) AS p FROM d),
df AS (SELECT w, count(*) AS c FROM pos GROUP BY w),
terms AS (SELECT t, w, o, c FROM (SELECT t, unnest(t) AS w, unnest(range(len(t))) AS o FROM (SELECT DISTINCT t FROM windows)) LEFT JOIN df USING (w)),
ranked AS (SELECT t, w, o, row_number() OVER (PARTITION BY t ORDER BY c, o, w) AS r FROM terms WHERE t IN (SELECT t FROM terms GROUP BY t HAVING count(c) = count(*))),
starts AS (SELECT doc_id, t, r, p - o AS s FROM ranked JOIN pos USING (w) WHERE r <= 2),
near AS (SELECT DISTINCT a.doc_id, a.t FROM starts a JOIN starts b ON a.doc_id = b.doc_id AND a.t = b.t AND abs(a.s - b.s) <= 3
         WHERE a.r = 1 AND b.r = least(2, len(a.t))),
nears AS (SELECT doc_id, count(DISTINCT item) AS c FROM near JOIN windows USING (t) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(coalesce(words.c, 0) AS BIGINT) AS n_hit, CAST(coalesce(items.c, 0) AS BIGINT) AS n_items,
       coalesce(h, sha256('')) AS items_sha256, coalesce(words.c, 0) > 0 AS contaminated, CAST(coalesce(nears.c, 0) AS BIGINT) AS n_near
FROM d LEFT JOIN words USING (doc_id) LEFT JOIN items USING (doc_id) LEFT JOIN nears USING (doc_id)
""",
}
