"""SQL of the operators that SQL can express, in DuckDB's dialect."""

#: Words are runs without space and U+0009 to U+000D.
_WORDS = "list_filter(string_split_regex(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda w: w <> '')"

OP5 = f"""
with d as (select doc_id, {_WORDS} as w from documents),
 win as (select doc_id, unnest(range(1, len(w) - 11)) as i, w from d where len(w) >= 13),
 keyed as (select doc_id, i, array_to_string(list_slice(w, i, i + 12), ' ') as k from win),
 first as (select k, min(doc_id) as least from keyed group by k),
 dup as (select distinct doc_id, unnest(range(i, i + 13)) as p from keyed join first using (k) where least < doc_id),
 gone as (select doc_id, list(p) as ps from dup group by doc_id),
 word as (select doc_id, unnest(w) as t, generate_subscripts(w, 1) as p from d),
 left_over as (select word.doc_id, array_to_string(list(t order by p), ' ') as kept
   from word anti join dup on word.doc_id = dup.doc_id and word.p = dup.p group by word.doc_id)
select d.doc_id, len(w)::bigint as n_words, coalesce(len(ps), 0)::bigint as n_removed,
 sha256(coalesce(kept, '')) as kept_sha256
from d left join gone using (doc_id) left join left_over using (doc_id)
"""

OP8 = f"""
with d as (select doc_id, coalesce(text, '') as t, {_WORDS} as w from documents),
 win as (select doc_id, unnest(range(1, len(w) - 3)) as i, w from d where len(w) >= 5),
 keyed as (select doc_id, i, array_to_string(list_slice(w, i, i + 4), ' ') as k from win),
 twice as (select doc_id, k from keyed group by doc_id, k having count(*) > 1),
 cover as (select distinct doc_id, unnest(range(i, i + 5)) as p from keyed semi join twice using (doc_id, k)),
 rep as (select doc_id, count(*) as n from cover group by doc_id),
 m as (select doc_id, len(w)::bigint as n_words, length(array_to_string(w, ''))::bigint as word_chars,
   len(regexp_extract_all(t, '[#*$%&|<>]'))::bigint as n_symbols,
   list_filter(string_split(t, chr(10)), lambda l: regexp_matches(l, '[^\\x20\\x09-\\x0D]')) as lines,
   len(string_split(t, chr(10))) as n_lines, regexp_matches(t, '\\p{{L}}') as letter,
   len(list_filter(w, lambda x: regexp_matches(x, '\\p{{L}}'))) as n_lettered,
   len(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '(\\.\\.\\.|…)[\\x20\\x09-\\x0D]*\\z'))) as n_broken,
   len(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '\\A[\\x20\\x09-\\x0D]*[-*•‣·]'))) as n_bullets,
   length(regexp_replace(t, '[^0-9]', '', 'g')) as n_digits, length(regexp_replace(t, '[^A-Z]', '', 'g')) as n_capitals,
   length(regexp_replace(t, '[^A-Za-z]', '', 'g')) as n_ascii, len(regexp_extract_all(t, 'https?://')) as n_links,
   coalesce(rep.n, 0)::bigint as n_repeat_words
  from d left join rep using (doc_id)),
 s as (select *, (len(lines) - len(list_distinct(lines)))::bigint as n_dup_lines,
   n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed from m)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
 not (base_failed or word_chars > 30 * n_words or word_chars < 2 * n_words or 10 * n_symbols > n_words
  or (n_dup_lines > 5 and 10 * n_dup_lines > 3 * n_lines) or not letter
  or 10 * n_lettered < 6 * n_words or 10 * n_broken > 3 * n_lines or 10 * n_bullets > 9 * n_lines
  or 2 * n_digits > word_chars or 10 * n_capitals > 6 * n_ascii or 5 * n_links > n_words) as kept
from s
"""


def _secret_spans(kind: str, order: int, pattern: str, group: int = 0, least: int = 0) -> str:
    """Spans of one kind: gaps and matches alternate, so their lengths give the offsets."""
    p = pattern.replace("'", "''")
    return f"""
select doc_id, '{kind}' as kind, {order} as ord, s as start, s + length(hit) as finish from (
 select doc_id, hit, val, sum(length(gap) + length(hit)) over (partition by doc_id order by n) - length(hit) as s from (
  select doc_id, unnest(list_slice(string_split_regex(t, '{p}'), 1, len(hits))) as gap, unnest(hits) as hit,
   unnest(vals) as val, unnest(range(len(hits))) as n
  from (select doc_id, coalesce(text, '') as t, regexp_extract_all(coalesce(text, ''), '{p}') as hits,
    regexp_extract_all(coalesce(text, ''), '{p}', {group}) as vals from documents) where len(hits) > 0))
where length(val) >= {least}"""


_ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
_KINDS = [
    _secret_spans("assign", 0, _ASSIGN, 2, 6),
    _secret_spans("access", 1, "AKIA[A-Z0-9]+", 0, 20),
    _secret_spans("hex", 2, "[0-9a-f]{24,}"),
    _secret_spans("private_key", 3, "-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    _secret_spans("github", 4, "gh[pousr]_[A-Za-z0-9]{36,}"),
    _secret_spans("jwt", 5, r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    _secret_spans("slack", 6, "xox[abprs]-[A-Za-z0-9-]{10,}"),
]

OP2 = f"""
with spans as ({" union all ".join(_KINDS)}),
 listed as (select doc_id, kind || ':' || start::bigint || ':' || finish::bigint as one, start, ord from spans)
select d.doc_id, coalesce(n_assign, 0)::bigint as n_assign, coalesce(n_access, 0)::bigint as n_access,
 coalesce(n_hex, 0)::bigint as n_hex, sha256(coalesce(base, '')) as base_sha256, coalesce(every, '') as spans
from documents d left join (select doc_id, count(*) filter (ord = 0) as n_assign, count(*) filter (ord = 1) as n_access,
  count(*) filter (ord = 2) as n_hex, string_agg(one, ',' order by start, ord) filter (ord < 3) as base,
  string_agg(one, ',' order by start, ord) as every from listed group by doc_id) using (doc_id)
"""

ORACLES = {"op2_secrets": OP2, "op5_substrings": OP5, "op8_rules": OP8}
