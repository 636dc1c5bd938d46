"""DuckDB SQL for the corpus queries that SQL can express."""

from urank.llm import chat, decontaminate, quality_rules

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_WORDS = rf"regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

DECONTAMINATION = f"""
with dw as (select doc_id, {_WORDS} as w from documents),
iw as (select item_id, {_WORDS} as w from benchmark),
at_item as (select item_id, w, least({decontaminate.WINDOW}, len(w)) as s, unnest(range(1, len(w) - least({decontaminate.WINDOW}, len(w)) + 2)) as p from iw where len(w) > 0),
win as (select distinct item_id, s, array_to_string(w[p:p + s - 1], ' ') as k from at_item),
sizes as (select distinct s from win),
at_doc as (select doc_id, w, s, unnest(range(1, len(w) - s + 2)) as p from dw, sizes where len(w) >= s),
hits as (select d.doc_id, d.p, d.s, win.item_id from at_doc d join win on d.s = win.s and array_to_string(d.w[d.p:d.p + d.s - 1], ' ') = win.k),
covered as (select doc_id, count(distinct q) as n from (select doc_id, unnest(range(p, p + s)) as q from hits) group by doc_id),
found as (select doc_id, count(*) as n, string_agg(i, ',' order by i) as ids from (select distinct doc_id, item_id::varchar as i from hits) group by doc_id)
select dw.doc_id, len(w)::bigint as n_words, coalesce(covered.n, 0)::bigint as n_hit, coalesce(found.n, 0)::bigint as n_items,
       sha256(coalesce(ids, '')) as items_sha256, coalesce(covered.n, 0) > 0 as contaminated
from dw left join covered on dw.doc_id = covered.doc_id left join found on dw.doc_id = found.doc_id
"""


def _quality_rules() -> str:
    """For tables whose languages all have a shipped word list; no row has another language here."""
    r = quality_rules
    space = r"\x20\x09-\x0D"
    one = [c.removesuffix("+").replace("'", "''") for c in r.CLASSES]
    counts = [f"len(regexp_extract_all(t, '{c}'))" for c in one]
    rest = f"length(t) - ({' + '.join(counts)})"
    lists = " ".join(f"when '1{k}' then [{', '.join(repr(w) for w in ws)}]" for k, ws in r.COMMON_WORDS.items())
    js = "sqrt(greatest(0, sum((case when p > 0 then p * log2(p / ((p + q) / 2)) else 0 end + case when q > 0 then q * log2(q / ((p + q) / 2)) else 0 end) / 2)))"
    return f"""
with d as (select doc_id, coalesce(text, '') as t, case when lang is null then '0' else '1' || lang end as lang, case when source is null then '0' else '1' || source end as source from documents),
b as (select *, regexp_extract_all(t, '[^{space}]+') as w, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^{space}]')) as lines,
             [{', '.join(counts)}, {rest}] as c, case lang {lists} else []::varchar[] end as common from d),
wins as (select doc_id, p, array_to_string(w[p:p + {r.REPEAT_WINDOW - 1}], ' ') as k from (select doc_id, w, unnest(range(1, len(w) - {r.REPEAT_WINDOW - 2})) as p from b where len(w) >= {r.REPEAT_WINDOW})),
again as (select doc_id, p from (select *, count(*) over (partition by doc_id, k) as n from wins) where n > 1),
repeated as (select doc_id, count(distinct q) as n from (select doc_id, unnest(range(p, p + {r.REPEAT_WINDOW})) as q from again) group by doc_id),
base as (select b.*, length(t) as n_chars, len(w)::bigint as n_words, (length(t) - c[2])::bigint as word_chars, c[{r.SYMBOLS + 1}]::bigint as n_symbols,
  (len(lines) - len(list_distinct(lines)))::bigint as n_dup_lines, coalesce(repeated.n, 0)::bigint as n_repeat_words from b left join repeated on b.doc_id = repeated.doc_id),
told as (select *, n_words < {r.MIN_WORDS} or 100 * n_repeat_words > {r.MAX_REPEAT_PERCENT} * n_words as base_failed from base),
listed as (select doc_id, lang, source, base_failed, x as bin, len(list_filter(w, lambda y: y = x)) as n from (select *, unnest(common) as x from told)),
bins as (
  select 'w' as kind, doc_id, lang, source, base_failed, bin, n from listed union all
  select 'w', t.doc_id, t.lang, t.source, t.base_failed, '*', len(t.w) - coalesce(l.n, 0) from told t left join (select doc_id, sum(n) as n from listed group by 1) l on t.doc_id = l.doc_id union all
  select 'c', doc_id, lang, source, base_failed, generate_subscripts(c, 1)::varchar, unnest(c) from told),
large as (select lang, source from bins where kind = 'c' and not base_failed group by lang, source having sum(n) >= {r.GUARD_REFERENCE}),
parts as (
  select kind, lang, part, bin, sum(n) as n, sum(sum(n)) over (partition by kind, lang, part) as total
  from (select bins.*, large.source as part from bins left join large using (lang, source) where not base_failed) group by kind, lang, part, bin),
enough as (select lang, part from parts where kind = 'c' group by lang, part having sum(n) >= {r.GUARD_REFERENCE}),
ref as (
  select kind, lang, bin, n, sum(n) over (partition by kind, lang) as total
  from (select kind, parts.lang as lang, bin, quantile_disc(floor(n / total * {r.PARTS}::double)::bigint, 0.5) as n
        from parts join enough on parts.lang = enough.lang and parts.part is not distinct from enough.part group by kind, parts.lang, bin)),
own as (select kind, doc_id, lang, bin, n, sum(n) over (partition by kind, doc_id) as total from bins),
pair as (select kind, doc_id, own.n / own.total as p, ref.n / ref.total as q from own join (select kind as rk, lang as rl, bin as rb, n, total from ref) ref on rk = kind and rl = lang and rb = bin where own.total > 0 and ref.total > 0),
js as (select kind, doc_id, {js} as dist from pair group by kind, doc_id),
none as (select lang, {js} as dist from (select lang, case when bin = '*' then 1.0::double else 0.0::double end as p, n / total as q from ref where kind = 'w') group by lang)
select told.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  not base_failed and not (coalesce(n_chars >= {r.GUARD_CHARS} and jc.dist > {r.MAX_CLASS_DISTANCE}::double, false)
    or coalesce(n_words >= {r.GUARD_WORDS} and jw.dist > none.dist * {r.WORD_PART}::double, false)) as kept
from told left join js jc on jc.kind = 'c' and jc.doc_id = told.doc_id left join js jw on jw.kind = 'w' and jw.doc_id = told.doc_id left join none on none.lang = told.lang
"""


ORACLES: dict[str, str] = {"op3_decontamination": DECONTAMINATION, "op4_quality_rules": _quality_rules(), "op6_chat_collapse": chat.ORACLE}
