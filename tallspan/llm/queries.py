"""Queries of the training-data operators and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .decontaminate import op2_decontaminate
from .editcounts import op8_token_counts
from .fingerprint import op5_fingerprint
from .html import op10_html
from .licenses import op9_licenses
from .lmscore import op3_lmscore
from .neardup import op7_neardup
from .packing import op1_packing
from .substrings import op6_substrings
from .toxicity import op4_toxicity


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_packing": op1_packing,
        "op2_decontaminate": op2_decontaminate,
        "op3_lmscore": op3_lmscore,
        "op4_toxicity": op4_toxicity,
        "op5_fingerprint": op5_fingerprint,
        "op6_substrings": op6_substrings,
        "op7_neardup": op7_neardup,
        "op8_token_counts": op8_token_counts,
        "op9_licenses": op9_licenses,
        "op10_html": op10_html,
    }


_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_ALNUM, _SPACED = r"'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'", r"'[^\x20\x09-\x0D]+'"

_DECONTAMINATE = f"""
WITH d AS MATERIALIZED (SELECT doc_id, regexp_extract_all({_LOWER}, {_ALNUM}) w FROM documents),
i AS (SELECT item_id::VARCHAR item, regexp_extract_all({_LOWER}, {_ALNUM}) w FROM benchmark WHERE item_id IS NOT NULL AND text IS NOT NULL),
s AS (SELECT item, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) k FROM i WHERE len(w) > 0),
win AS MATERIALIZED (SELECT DISTINCT item, list_slice(w, k, k + 9) g FROM s),
n AS (SELECT DISTINCT len(g)::BIGINT n FROM win),
p AS (SELECT doc_id, n, w, unnest(range(1, len(w) - n + 2)) k FROM d, n WHERE len(w) >= n),
m AS MATERIALIZED (SELECT doc_id, n, k, item FROM (SELECT doc_id, n, k, list_slice(w, k, k + n - 1) g FROM p) JOIN win USING (g)),
h AS (SELECT doc_id, count(DISTINCT x) c FROM (SELECT doc_id, unnest(range(k, k + n)) x FROM (SELECT DISTINCT doc_id, n, k FROM m)) GROUP BY doc_id),
f AS (SELECT doc_id, count(DISTINCT item) c, array_to_string(list_sort(list(DISTINCT item)), ',') items FROM m GROUP BY doc_id)
SELECT doc_id, len(w)::BIGINT n_words, coalesce(h.c, 0)::BIGINT n_hit, coalesce(f.c, 0)::BIGINT n_items, sha256(coalesce(items, '')) items_sha256, coalesce(h.c, 0) > 0 contaminated
FROM d LEFT JOIN h USING (doc_id) LEFT JOIN f USING (doc_id)"""

_SUBSTRINGS = f"""
WITH d AS MATERIALIZED (SELECT doc_id, regexp_extract_all(coalesce(text, ''), {_SPACED}) w FROM documents),
p AS MATERIALIZED (SELECT doc_id, k, md5(array_to_string(list_slice(w, k, k + 12), ' ')) g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 11)) k FROM d WHERE len(w) >= 13)),
least_of AS (SELECT g, min(doc_id) first FROM p GROUP BY g),
gone AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(range(k, k + 13)) x FROM p JOIN least_of USING (g) WHERE first < doc_id),
words AS (SELECT doc_id, unnest(w) word, unnest(range(1, len(w) + 1)) x FROM d),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY x) k FROM words ANTI JOIN gone USING (doc_id, x) GROUP BY doc_id),
c AS (SELECT doc_id, count(*) n FROM gone GROUP BY doc_id)
SELECT doc_id, len(w)::BIGINT n_words, coalesce(n, 0)::BIGINT n_removed, sha256(coalesce(k, '')) kept_sha256 FROM d LEFT JOIN c USING (doc_id) LEFT JOIN kept USING (doc_id)"""

_NEARDUP = f"""
WITH RECURSIVE d AS MATERIALIZED (SELECT doc_id, regexp_extract_all({_LOWER}, {_SPACED}) w FROM documents),
sh AS MATERIALIZED (SELECT DISTINCT doc_id, md5(array_to_string(g, ' ')) s FROM (SELECT doc_id, list_slice(w, k, k + 4) g FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) k FROM d WHERE len(w) > 0))),
size AS MATERIALIZED (SELECT doc_id, count(*) n, md5(string_agg(s, '' ORDER BY s)) t FROM sh GROUP BY doc_id),
cls AS MATERIALIZED (SELECT t, n, min(doc_id) id FROM size GROUP BY t, n),
r AS MATERIALIZED (SELECT doc_id id, s FROM sh SEMI JOIN cls ON doc_id = id),
pair AS (SELECT x.id a, y.id b, count(*) c FROM r x JOIN r y ON x.s = y.s AND x.id < y.id GROUP BY 1, 2),
link AS MATERIALIZED (SELECT a, b FROM pair JOIN cls p ON p.id = a JOIN cls q ON q.id = b WHERE 100 * c >= 85 * (p.n + q.n - c)),
both_ways AS MATERIALIZED (SELECT a, b FROM link UNION SELECT b, a FROM link),
reach AS (SELECT id, id other FROM cls UNION SELECT reach.id, b FROM reach JOIN both_ways ON other = a),
top AS (SELECT id, min(other) c FROM reach GROUP BY id)
SELECT d.doc_id, coalesce(size.n, 0)::BIGINT n_shingles, coalesce(c, d.doc_id)::BIGINT component_id, coalesce(c, d.doc_id) = d.doc_id kept FROM d LEFT JOIN size USING (doc_id) LEFT JOIN cls USING (t, n) LEFT JOIN top USING (id)"""


def oracle_sql() -> dict[str, str]:
    """SQL of the queries that it can express; the others are tested against brute-force versions."""
    return {"op2_decontaminate": _DECONTAMINATE, "op6_substrings": _SUBSTRINGS, "op7_neardup": _NEARDUP}
