"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

_WORD = r"[^\x20\x09-\x0D]+"


OP5 = rf"""
with w as (
  select doc_id, coalesce(text, '') as text, regexp_extract_all(coalesce(text, ''), '{_WORD}') as w,
         [x for x in string_split(coalesce(text, ''), chr(10)) if regexp_matches(x, '{_WORD}')] as l
  from documents
), m as (
  select doc_id, text, w, l, len(w)::bigint as n_words, length(array_to_string(w, ''))::bigint as word_chars,
         length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g'))::bigint as n_symbols,
         length(regexp_replace(text, '[^!]+', '', 'g'))::bigint as n_bangs,
         (len(l) - len(list_distinct(l)))::bigint as n_dup_lines, len(l)::bigint as n_lines
  from w
), g as (
  select doc_id, i, array_to_string(w[i:i + 4], ' ') as k
  from (select doc_id, w, unnest(range(1, len(w) - 3)) as i from m where len(w) >= 5)
), r as (
  select doc_id, i from (select doc_id, i, count(*) over (partition by doc_id, k) as n from g) where n > 1
), c as (
  select doc_id, count(distinct i + j)::bigint as n from r, (select unnest(range(0, 5)) as j) group by doc_id
), b as (
  select m.*, coalesce(c.n, 0) as n_repeat_words from m left join c using (doc_id)
), f as (
  select *, (n_words < 10)::bigint + 2 * (100 * n_repeat_words > 20 * n_words)::bigint
    + 4 * (n_symbols >= 3 and 100 * n_symbols > 10 * n_words)::bigint
    + 8 * (word_chars < 2 * n_words or word_chars > 20 * n_words)::bigint
    + 16 * (n_dup_lines >= 3 and 100 * n_dup_lines > 30 * n_lines)::bigint
    + 32 * (n_bangs >= 5 and 100 * n_bangs > 50 * n_words)::bigint as failures
  from b
)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       failures & 3 <> 0 as base_failed, failures = 0 as kept, failures
from f
"""

OP8 = """
with n as (
  select doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as norm from documents
), g as (select norm, max(doc_id) as keep_id, count(*)::bigint as group_size from n group by norm)
select doc_id, keep_id, group_size, doc_id = keep_id as kept, sha256(norm) as text_sha256 from n join g using (norm)
"""

ORACLES = {"op5_quality_rules": OP5, "op8_content_sort": OP8}
