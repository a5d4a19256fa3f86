"""DuckDB SQL of the operators that SQL can express: passage dedup, WARC records, decontamination."""

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_NEXT = " || ' ' || ".join(["word", *(f"lead(word, {i}) over w" for i in range(1, 13))])

OP5 = f"""with t as materialized (select row_number() over () rn, doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') words from documents),
wd as materialized (select rn, doc_id, unnest(words) word, unnest(range(1, len(words) + 1)) p from t),
win as materialized (select rn, doc_id, p, {_NEXT} s from wd window w as (partition by rn order by p)),
least_id as (select s, min(doc_id) d from win where s is not null group by 1),
bad as (select rn, p from win join least_id using (s) where d < doc_id),
hit as materialized (select distinct rn, p + k.range p from bad, range(13) k),
kept as (select wd.rn, string_agg(word, ' ' order by wd.p) s from wd left join hit on hit.rn = wd.rn and hit.p = wd.p where hit.p is null group by 1),
gone as (select rn, count(*) n from hit group by 1)
select doc_id, len(words)::bigint n_words, coalesce(gone.n, 0)::bigint n_removed, sha256(coalesce(kept.s, '')) kept_sha256
from t left join kept on kept.rn = t.rn left join gone on gone.rn = t.rn"""

_BITS = "list_reduce(list_transform(string_split(sha1(coalesce(html, '')), ''), lambda c: substr('0000000100100011010001010110011110001001101010111100110111101111', 4 * (strpos('0123456789abcdef', c) - 1) + 1, 4)), lambda a, b: a || b)"
_DIGIT = " + ".join(f"{1 << (4 - i)} * cast(substr(bits, 5 * k + {i + 1}, 1) as integer)" for i in range(5))

OP7 = f"""with p as (select page_id, strlen(coalesce(html, '')) n, {_BITS} bits, max(page_id) over (partition by coalesce(html, '')) best, count(*) over (partition by coalesce(html, '')) same from pages)
select page_id, n::bigint payload_bytes, array_to_string(list_transform(range(32), lambda k: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', cast(1 + {_DIGIT} as bigint), 1)), '') payload_digest,
  case when same = 1 or page_id = best then 'response' else 'revisit' end record_type, case when same = 1 or page_id = best then null else best end refers_to from p"""

_WORDS = f"regexp_extract_all({_LOWER}, '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"

OP9 = f"""with t as materialized (select row_number() over () rn, doc_id, {_WORDS} words from documents),
wd as materialized (select rn, unnest(words) word, unnest(range(1, len(words) + 1)) p from t),
win as materialized (select rn, p, {_NEXT} s from wd window w as (partition by rn order by p)),
b as materialized (select cast(item_id as varchar) item, {_WORDS} words from benchmark),
long_items as (select distinct item, array_to_string(words[i:i + 12], ' ') s from (select item, words, unnest(range(1, len(words) - 11)) i from b where len(words) >= 13)),
short_items as (select distinct item, words[1] first_word, array_to_string(words, ' ') s, len(words) n from b where len(words) between 1 and 12),
found as materialized (select rn, p, 13 n, item from win join long_items using (s)
  union all select wd.rn, wd.p, i.n, item from wd join short_items i on wd.word = i.first_word join t on t.rn = wd.rn where array_to_string(t.words[wd.p:wd.p + i.n - 1], ' ') = i.s),
hit as (select rn, count(*) n from (select distinct rn, unnest(range(p, p + n)) q from found) group by 1),
items as (select rn, count(*) n, string_agg(item, ',' order by item) s from (select distinct rn, item from found) group by 1)
select doc_id, len(words)::bigint n_words, coalesce(hit.n, 0)::bigint n_hit, coalesce(items.n, 0)::bigint n_items, sha256(coalesce(items.s, '')) items_sha256,
  coalesce(hit.n, 0) > 0 and 20 * coalesce(hit.n, 0) >= len(words) contaminated
from t left join hit on hit.rn = t.rn left join items on items.rn = t.rn"""
