"""The queries of this subpackage, by name, and the SQL that gives the same rows."""

from __future__ import annotations

from .chat_format import op10_chat_format
from .decontamination import OP1_SQL, op1_decontamination
from .exact_dedup import OP2_SQL, op2_exact_dedup
from .html_extract import op6_html_extract
from .jaccard_join import op7_jaccard_join
from .language_id import op8_language_id
from .packing import op4_packing
from .quality import op5_quality
from .token_counts import op3_token_counts
from .token_output import op9_token_output

QUERIES = {
    "op1_decontamination": op1_decontamination,
    "op2_exact_dedup": op2_exact_dedup,
    "op3_token_counts": op3_token_counts,
    "op4_packing": op4_packing,
    "op5_quality": op5_quality,
    "op6_html_extract": op6_html_extract,
    "op7_jaccard_join": op7_jaccard_join,
    "op8_language_id": op8_language_id,
    "op9_token_output": op9_token_output,
    "op10_chat_format": op10_chat_format,
}

OP7_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words FROM documents
), s AS (
  SELECT DISTINCT doc_id, shingle FROM (
    SELECT doc_id, unnest(CASE WHEN len(words) >= 5 THEN list_transform(range(1, len(words) - 3), lambda i: array_to_string(words[i : i + 4], ' ')) WHEN len(words) > 0 THEN [array_to_string(words, ' ')] ELSE [] END) AS shingle FROM w)
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), o AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM s a JOIN s b ON a.shingle = b.shingle AND a.doc_id <> b.doc_id GROUP BY ALL
), l AS (SELECT a, b FROM o JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * shared >= 75 * (x.n + y.n - shared)
), r AS (SELECT doc_id AS d, doc_id AS c FROM documents UNION SELECT r.d, l.b FROM r JOIN l ON r.c = l.a)
SELECT d AS doc_id, CAST(coalesce(max(n), 0) AS BIGINT) AS n_shingles, min(c) AS component_id FROM r LEFT JOIN n ON n.doc_id = d GROUP BY d
"""

SQL = {
    "op1_decontamination": OP1_SQL,
    "op2_exact_dedup": OP2_SQL,
    "op7_jaccard_join": OP7_SQL,
}
