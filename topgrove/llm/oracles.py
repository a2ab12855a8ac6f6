"""SQL for the corpus operators that SQL can express, for DuckDB on the given tables."""

from __future__ import annotations

from topgrove.llm.op9_quality_rules import CLASSES, COMMON_WORDS, LANGUAGES, MAX_CLASS_DISTANCE, MAX_WORD_DISTANCE, MIN_CHARS, MIN_COMMON_WORDS, MIN_WORDS

_WORDS = r"regexp_extract_all({0}, '[^\x20\x09-\x0D]+')"
_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

SUBSTRING_DEDUP = f"""
with d as (select doc_id, {_WORDS.format("coalesce(text, '')")} as w from documents),
g as (select doc_id, w, unnest(range(1, len(w) - 18)) as s from d where len(w) >= 20),
h as (select doc_id, s, md5(array_to_string(w[s:s + 19], ' ')) as k from g),
r as (select doc_id, s, row_number() over (partition by k order by doc_id, s) as place from h),
c as (select distinct doc_id, s + j as p from r, (select unnest(range(0, 20)) as j) where place > 1),
p as (select doc_id, unnest(w) as word, unnest(range(1, len(w) + 1)) as p from d),
k as (select p.doc_id, string_agg(word, ' ' order by p.p) as kept, count(*) as n from p left join c on c.doc_id = p.doc_id and c.p = p.p where c.p is null group by 1)
select d.doc_id, cast(len(w) as bigint) as n_words, cast(len(w) - coalesce(n, 0) as bigint) as n_removed, sha256(coalesce(kept, '')) as kept_sha256
from d left join k on k.doc_id = d.doc_id
"""

NEAR_DEDUP = f"""
with recursive d as (select doc_id, {_WORDS.format(_LOWER)} as w from documents),
s as (select distinct doc_id, array_to_string(w[i:i + 2], ' ') as g from (select doc_id, w, unnest(range(1, greatest(len(w) - 1, 2))) as i from d where len(w) > 0)),
n as (select doc_id, count(*) as n from s group by 1),
i as (select x.doc_id as a, y.doc_id as b, count(*) as shared from s x join s y on x.g = y.g and x.doc_id < y.doc_id group by 1, 2),
l as (select a, b from i join n p on p.doc_id = a join n q on q.doc_id = b where 100 * shared >= 85 * (p.n + q.n - shared)),
e as (select a, b from l union select b, a from l union select doc_id, doc_id from d),
r as (select a, b from e union select r.a, e.b from r join e on e.a = r.b),
m as (select a, min(b) as component_id from r group by 1)
select d.doc_id, cast(coalesce(n.n, 0) as bigint) as n_shingles, component_id, d.doc_id = component_id as kept
from d left join n on n.doc_id = d.doc_id join m on m.a = d.doc_id
"""


def _quality_rules() -> str:
    space = r"[ \t-\r]"
    without = lambda pattern: f"(length(t) - length(regexp_replace(t, '{pattern}', '', 'g')))"
    patterns = [c.replace("'", "''") + "+" for c in CLASSES]
    classes = ", ".join(f"{without(p)}::double" for p in patterns)
    common = ", ".join("'" + w + "'" for w in COMMON_WORDS)
    counts = ", ".join(f"len(list_filter(k, lambda x: x = '{w}'))::double" for w in COMMON_WORDS)
    n_classes, n_common = len(CLASSES) + 1, len(COMMON_WORDS)
    sums = ", ".join([f"sum(chars[{i + 1}]) as c{i}" for i in range(n_classes)] + [f"sum(common[{i + 1}]) as k{i}" for i in range(n_common)])
    rc, rk = "[" + ", ".join(f"c{i}" for i in range(n_classes)) + "]", "[" + ", ".join(f"k{i}" for i in range(n_common)) + "]"
    part = "case when {0} > 0 then {0} * log2(2 * {0} / ({0} + {1})) else 0 end"
    distance = lambda counts, total, ref: f"sqrt(greatest(0, list_sum(list_transform(list_zip({counts}, {ref}), lambda z: ({part.format(f'(z[1] / {total})', 'z[2]')} + {part.format('z[2]', f'(z[1] / {total})')}) / 2))))"
    near = "(class_distance is null or class_distance <= {0}) and (word_distance is null or word_distance <= {1})".format(MAX_CLASS_DISTANCE, MAX_WORD_DISTANCE)
    return f"""
with b as (select doc_id, case when lang in ({", ".join(f"'{x}'" for x in LANGUAGES)}) then lang else '*' end as lg, coalesce(text, '') as t from documents),
w as (select *, {_WORDS.format("t")} as w, list_filter(string_split(t, chr(10)), lambda x: regexp_replace(x, '{space}+', '', 'g') <> '') as lines from b),
f as (select doc_id, lg, length(t) as n_chars, len(w) as n_words, {without("[#*$%&|<>]+")} as n_symbols, len(lines) - len(list_distinct(lines)) as n_dup_lines, [{classes}] as c,
  list_filter(list_transform(w, lambda x: rtrim(lower(x), '.,;:!?')), lambda x: x in ({common})) as k from w),
h as (select *, list_append(c, n_chars - list_sum(c)) as chars, [{counts}] as common, len(k) as n_common from f),
g as (select doc_id, i, array_to_string(w[i:i + 4], ' ') as gram from (select doc_id, w, unnest(range(1, len(w) - 3)) as i from w where len(w) >= 5)),
dup as (select doc_id, i from (select doc_id, i, count(*) over (partition by doc_id, gram) as times from g) where times > 1),
rep as (select doc_id, count(distinct i + j) as n_repeat_words from dup, (select unnest(range(0, 5)) as j) group by 1),
sums as (select lg, {sums} from h group by 1 union all select '**', {sums} from h),
ref as (select lg, list_transform({rc}, lambda x: x / list_sum({rc})) as rc, list_transform({rk}, lambda x: case when list_sum({rk}) > 0 then x / list_sum({rk}) else 0 end) as rk from sums),
j as (select h.*, coalesce(n_repeat_words, 0) as n_repeat_words,
  case when n_chars >= {MIN_CHARS} then {distance("chars", "n_chars", "rc")} end as class_distance,
  case when n_common >= {MIN_COMMON_WORDS} and n_words >= {MIN_WORDS} then {distance("common", "n_common", "rk")} end as word_distance
  from h left join rep using (doc_id) join ref on ref.lg = case when h.lg = '*' then '**' else h.lg end),
v as (select *, n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed from j)
select doc_id, cast(n_words as bigint) as n_words, cast(n_chars - c[{len(CLASSES)}] as bigint) as word_chars, cast(n_symbols as bigint) as n_symbols, cast(n_dup_lines as bigint) as n_dup_lines,
  cast(n_repeat_words as bigint) as n_repeat_words, base_failed, not base_failed and {near} as kept from v
"""


SQL = {"op2_substring_dedup": SUBSTRING_DEDUP, "op5_minhash_near_dedup": NEAR_DEDUP, "op9_quality_rules": _quality_rules()}
