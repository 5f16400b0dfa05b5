"""DuckDB SQL for the queries that SQL can express on whole tables.

Left out: token counts (merging is sequential), language identification (trained models)
and sentence spans (their hashed runs are data-dependent); brute force tests cover those.
"""

from __future__ import annotations

from .op4_quality_rules import MEASURES
from .op8_mixing import KEYS

WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

WARC = """with d as (select page_id, strlen(coalesce(html, ''))::bigint as payload_bytes, sha1(coalesce(html, '')) as payload_digest from pages),
 top as (select payload_digest, max(page_id) as first_page from d where payload_bytes >= 1000 group by 1)
 select page_id, payload_bytes, d.payload_digest, case when payload_bytes >= 1000 and first_page <> page_id then 'revisit' else 'response' end as record_type,
  case when payload_bytes >= 1000 and first_page <> page_id then first_page end as refers_to from d left join top using (payload_digest)"""

CHAT = r"""with c as (select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all select -7, 0, 'user', '\### Assistant: </turn> ok' union all select -7, 1, 'assistant', '\### Assistant: </turn> ok')
 select conv_id, count(*) as n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text)) as turns_sha256,
  coalesce(sum(case when role = 'assistant' then length(text) end), 0)::bigint as loss_chars,
  sha256(coalesce(string_agg(text, '' order by turn, role, text) filter (role = 'assistant'), '')) as loss_sha256,
  sum(16 + length(replace(replace(replace(role, '\', '\\'), '<', '\<'), '>', '\>')) + length(replace(replace(text, '\', '\\'), '<', '\<')))::bigint as formatted_chars
 from c group by conv_id"""


def quality(spread: int = 4, least_docs: int = 200) -> str:
    def measure(expression: str) -> str:
        return expression.replace(" div ", " // ")

    rows = " union all ".join(f"select lang, source, '{m}' as measure, ({measure(e)})::bigint as v from good" for m, e, _, _ in MEASURES)
    pick = lambda q: f"case when o.docs >= {least_docs} then o.{q} when l.docs >= {least_docs} then l.{q} else a.{q} end"
    cut, within = [], []
    for m, e, width, both in MEASURES:
        reach = f"greatest(q3 - q1, {width}) * {spread}"
        cut.append(f"max(case when measure = '{m}' then q3 + {reach} end) as {m}_high, max(case when measure = '{m}' then q1 - {reach} end) as {m}_low")
        within.append(f"coalesce({measure(e)} <= {m}_high, true)")
        if both:
            within.append(f"coalesce({measure(e)} >= {m}_low, true)")
    quart = "select {keys} measure, max(docs) as docs, min(case when below * 4 >= docs then bucket end) as q1, min(case when below * 4 >= docs * 3 then bucket end) as q3 from (select *, sum(n) over (partition by {keys} measure order by bucket) as below, sum(n) over (partition by {keys} measure) as docs from (select {keys} measure, bucket, sum(n) as n from sk group by all)) group by all"
    return rf"""with d as (select doc_id, coalesce(lang, '') as lang, coalesce(source, '') as source, coalesce(text, '') as text, regexp_extract_all(coalesce(text, ''), '{WORD}') as w from documents),
 lines as (select doc_id, count(*) - count(distinct line) as dup from (select doc_id, unnest(string_split(text, chr(10))) as line from d) where regexp_matches(line, '{WORD}') group by 1),
 tri as (select doc_id, i, w[i] as a, w[i + 1] as b, w[i + 2] as c from (select doc_id, w, unnest(range(1, len(w) - 1)) as i from d where len(w) > 2)),
 twice as (select t.doc_id, t.i from tri t join (select doc_id, a, b, c from tri group by all having count(*) > 1) x using (doc_id, a, b, c)),
 rep as (select doc_id, count(distinct i + j) as n from twice, (values (0), (1), (2)) o(j) group by 1),
 m as (select d.doc_id, lang, source, len(w)::bigint as n_words, length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g'))::bigint as word_chars, length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::bigint as n_symbols,
  coalesce(dup, 0)::bigint as n_dup_lines, coalesce(rep.n, 0)::bigint as n_repeat_words from d left join lines using (doc_id) left join rep using (doc_id)),
 b as (select *, n_words < 50 or 100 * n_repeat_words > 50 * n_words as base_failed from m), good as (select * from b where not base_failed),
 sk as (select lang, source, measure, v - v % (1 << greatest(length(bin(v)) - 6, 0)) as bucket, count(*) as n from ({rows}) group by all),
 own as ({quart.format(keys="lang, source,")}), bylang as ({quart.format(keys="lang,")}), everything as ({quart.format(keys="")}),
 f as (select o.lang, o.source, o.measure, {pick("q1")} as q1, {pick("q3")} as q3 from own o join bylang l on l.lang = o.lang and l.measure = o.measure join everything a on a.measure = o.measure),
 fences as (select lang, source, {", ".join(cut)} from f group by all)
 select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, not base_failed and {" and ".join(within)} as kept from b left join fences using (lang, source)"""


DECONTAMINATE = rf"""with wordlist as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w from documents),
 items as (select item_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w from benchmark),
 pats as (select distinct item_id, m, array_to_string(w[i:i + m - 1], ' ') as s from (select item_id, w, least(len(w), 10) as m, unnest(range(1, len(w) - least(len(w), 10) + 2)) as i from items where len(w) > 0)),
 wins as (select doc_id, m, i, array_to_string(w[i:i + m - 1], ' ') as s from (select doc_id, w, m, unnest(range(1, len(w) - m + 2)) as i from wordlist, (select distinct m from pats) where len(w) >= m)),
 found as (select doc_id, item_id, wins.m, i from wins join pats on wins.m = pats.m and wins.s = pats.s),
 hit as (select doc_id, count(distinct place) as n from (select doc_id, unnest(range(i, i + m)) as place from found) group by 1),
 its as (select doc_id, count(*) as n, string_agg(item, ',' order by item) as s from (select distinct doc_id, item_id::varchar as item from found) group by 1)
 select doc_id, len(w)::bigint as n_words, coalesce(hit.n, 0)::bigint as n_hit, coalesce(its.n, 0)::bigint as n_items, sha256(coalesce(its.s, '')) as items_sha256, coalesce(hit.n, 0) > 0 as contaminated
 from wordlist left join hit using (doc_id) left join its using (doc_id)"""


def mixing(flatten: float = 0.8, rounds: int = 12, seed: str = "mix") -> str:
    steps, last = [], "c0"
    for i in range(rounds):
        for key in KEYS:
            name = f"c{i * len(KEYS) + KEYS.index(key) + 1}"
            steps.append(f"{name} as materialized (select * replace (case when sum(weight) over (partition by {key}) > 0 then weight * target_{key} / sum(weight) over (partition by {key}) else 0 end as weight) from {last})")
            last = name
    targets = ", ".join(f"t_{k} as (select {k}, p / sum(p) over () as target_{k} from (select {k}, pow(sum(tokens)::double, {flatten}) as p from cells group by 1 having sum(tokens) > 0))" for k in KEYS)
    joins = " ".join(f"join t_{k} using ({k})" for k in KEYS)
    return rf"""with d as (select doc_id, coalesce(source, '') as source, coalesce(lang, '') as lang, len(regexp_extract_all(coalesce(text, ''), '{WORD}'))::bigint as tokens from documents),
 t as (select *, case when tokens < 100 then 'note' when tokens < 400 then 'article' when tokens < 1600 then 'report' else 'book' end as topic from d),
 cells as materialized (select source, lang, topic, sum(tokens)::bigint as tokens from t group by all), {targets},
 c0 as materialized (select *, tokens::double as weight from cells {joins} where tokens > 0), {", ".join(steps)},
 pr as (select source, lang, topic, least(1.0, weight / tokens * (1.0 / max(weight / tokens) over ())) as p from {last})
 select doc_id, source as mix_source, lang as mix_lang, topic as mix_topic, tokens as mix_tokens, round(coalesce(p, 1.0), 6) as mix_probability,
  ('0x' || substr(md5('{seed}:' || doc_id::varchar), 1, 13))::bigint::double / 4503599627370496.0 < coalesce(p, 1.0) as mix_kept from t left join pr using (source, lang, topic)"""


NEAR = rf"""with recursive wordlist as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{WORD}') as w from documents),
 sh as materialized (select distinct doc_id, case when len(w) = 1 then w[1] else w[i] || ' ' || w[i + 1] end as s from (select doc_id, w, unnest(range(1, greatest(len(w), 2))) as i from wordlist where len(w) > 0)),
 n as materialized (select doc_id, count(*) as n from sh group by 1),
 pairs as (select x.doc_id as a, y.doc_id as b, count(*) as both_n from sh x join sh y on x.s = y.s and x.doc_id < y.doc_id group by all),
 links as materialized (select a, b from pairs join n p on p.doc_id = a join n q on q.doc_id = b where 100 * both_n >= 80 * (p.n + q.n - both_n)),
 sides as materialized (select a, b from links union all select b, a from links),
 reach as (select doc_id, doc_id as r from wordlist union select s.a, r.r from reach r join sides s on s.b = r.doc_id)
 select doc_id, coalesce(any_value(n.n), 0)::bigint as n_shingles, min(r) as component_id, min(r) = doc_id as kept from reach left join n using (doc_id) group by doc_id"""

SUBSTRINGS = """with d as (select doc_id, hex(encode(coalesce(text, ''))) as h from documents),
 wins as (select doc_id, i, substr(h, 2 * i + 1, 200) as s from (select doc_id, h, unnest(range(0, strlen(h) // 2 - 99)) as i from d where strlen(h) >= 200)),
 later as materialized (select doc_id, i from (select doc_id, i, row_number() over (partition by s order by doc_id, i) as r from wins) where r > 1),
 edge as (select doc_id, i, sum(x) as x from (select doc_id, i, 1 as x from later union all select doc_id, i + 100, -1 from later) group by all),
 depth as (select doc_id, i, sum(x) over (partition by doc_id order by i) as x, lead(i) over (partition by doc_id order by i) as j from edge),
 runs as materialized (select doc_id, min(i) as a, max(j) as b from (select *, sum(fresh) over (partition by doc_id order by i) as part from (select *, case when lag(x, 1, 0) over (partition by doc_id order by i) = 0 then 1 else 0 end as fresh from depth) where x > 0) group by doc_id, part),
 gaps as (select doc_id, coalesce(lag(b) over (partition by doc_id order by a), 0) as a, a as b from runs union all select doc_id, max(b), null from runs group by doc_id),
 kept as (select doc_id, string_agg(case when g.b is null then substr(h, 2 * g.a + 1) else substr(h, 2 * g.a + 1, 2 * (g.b - g.a)) end, '' order by g.a) as k from gaps g join d using (doc_id) group by doc_id),
 total as (select doc_id, sum(b - a) as n, count(*) as spans from runs group by doc_id)
 select doc_id, (strlen(h) // 2)::bigint as n_bytes, coalesce(total.n, 0)::bigint as n_removed, coalesce(spans, 0)::bigint as n_spans, sha256(unhex(coalesce(k, h))) as kept_sha256
 from d left join kept using (doc_id) left join total using (doc_id)"""


def oracles() -> dict[str, str]:
    return {
        "op2_warc_index": WARC,
        "op3_chat_examples": CHAT,
        "op4_quality_rules": quality(),
        "op6_decontaminate": DECONTAMINATE,
        "op8_mixing": mixing(),
        "op9_near_duplicates": NEAR,
        "op10_substring_dedup": SUBSTRINGS,
    }
