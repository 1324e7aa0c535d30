"""DuckDB statements for the operators that SQL can express on whole tables."""

from __future__ import annotations

from kdiff.llm.common import LOWER, UPPER
from kdiff.llm.licenses import HINTS, RULES, SENTENCES

WORDS = r"regexp_extract_all({0}, '[^\x20\x09-\x0D]+')"


def license_scan() -> str:
    known = ", ".join(f"('{k}', '{s}')" for k, s in SENTENCES.items())
    rules = ", ".join(f"({k}, '{n}', '{n}={r}')" for k, (n, r) in enumerate(RULES))
    line = "seq || ','"
    for k, (_, r) in enumerate(RULES):
        line = f"replace({line}, '{r.replace(' ', ',')},', '#{k}#')"
    return rf"""with known(id, s) as (values {known}), rules(k, lic, named) as (values {rules}),
    cut as (select doc_id, string_split_regex(regexp_replace(coalesce(text, ''), '[.!?;]+(\s|$)', chr(10), 'g'), ':\s*\n|\n') as l from documents),
    flat as (select doc_id, unnest(l) as raw, generate_subscripts(l, 1) as i from cut),
    norm as (select doc_id, i, trim(regexp_replace(replace(lower(raw), 'licence', 'license'), '[^a-z0-9]+', ' ', 'g')) as s from flat),
    hit as (select doc_id, i, id from norm left join known using (s) where s <> '' and (id is not null or regexp_matches(s, '{HINTS}'))),
    ids as (select doc_id, string_agg(id, ',' order by i) as seq, count(*) - count(id) as unknown from hit group by doc_id),
    found as (select doc_id, regexp_extract_all({line}, '#([0-9]+)#', 1) as m from ids where seq is not null),
    each as (select doc_id, unnest(m)::int as k, generate_subscripts(m, 1) as i from found),
    named as (select doc_id, string_agg(named, ',' order by i) as matches, array_to_string(list_sort(list_distinct(list(lic))), ',') as licenses from each join rules using (k) group by doc_id)
    select d.doc_id, coalesce(replace(ids.seq, ',', ' '), '') as sentence_ids, coalesce(matches, '') as matches, coalesce(licenses, '') as licenses, coalesce(unknown, 0)::bigint as n_unknown
    from documents d left join ids using (doc_id) left join named using (doc_id)"""


def ngram_join(n: int = 3, num: int = 90) -> str:
    return f"""with recursive w as materialized (select doc_id, {WORDS.format(f"translate(coalesce(text, ''), '{UPPER}', '{LOWER}')")} as l from documents),
    g as materialized (select distinct doc_id, case when len(l) < {n} then array_to_string(l, ' ') else array_to_string(l[i : i + {n - 1}], ' ') end as t from (select doc_id, l, unnest(generate_series(1, greatest(len(l) - {n - 1}, 1))) as i from w where len(l) > 0)),
    s as materialized (select doc_id, count(*) as n from g group by doc_id),
    c as (select a.doc_id as a, b.doc_id as b, count(*) as shared from g a join g b on a.t = b.t and a.doc_id < b.doc_id group by all),
    e as materialized (select a, b from c join s x on x.doc_id = a join s y on y.doc_id = b where 100 * shared >= {num} * (x.n + y.n - shared)),
    e2 as materialized (select a, b from e union all select b, a from e),
    r(v, u) as (select a, a from e2 union select r.v, e2.b from r join e2 on e2.a = r.u)
    select w.doc_id, coalesce(s.n, 0)::bigint as n_shingles, coalesce(m, w.doc_id)::bigint as component_id from w left join s using (doc_id) left join (select v as doc_id, min(u) as m from r group by v) using (doc_id)"""


def _share(nodes: str, name: str, parent: str, keys: list[str]) -> str:
    """Common table expressions that give each of ``nodes`` (keys, weight, supply, budget) its share, as ``name``."""
    order = f"partition by {parent} order by need, {', '.join(keys)}"
    before = f"{order} rows between unbounded preceding and 1 preceding"
    return f"""{name}0 as (select *, case when weight > 0 then supply / weight else 0.0 end as need, case when weight > 0 then supply else 0 end as s_ from {nodes}),
    {name}1 as (select *, coalesce(sum(s_) over ({before}), 0) as filled, sum(weight) over (partition by {parent}) - coalesce(sum(weight) over ({before}), 0) as open_ from {name}0),
    {name}2 as (select *, case when open_ > 1e-12 then (budget - filled)::double / open_ end as level_ from {name}1),
    {name}3 as (select *, min(case when not (need <= level_) then struct_pack(a := need, b := ({', '.join(keys)}), c := level_) end) over (partition by {parent}) as f from {name}2),
    {name} as (select *, greatest(floor(case when f is null then s_::double else least(s_::double, f.c * weight) end + 1e-6), 0)::bigint as own from {name}3)"""


def mixing(weights: dict[tuple[str, str], float], epochs: int = 3, seed: str = "mix") -> str:
    def weight(level):
        return "(case " + " ".join(f"when {level} = '{n}' then {w!r}" for (at, n), w in sorted(weights.items()) if at == level) + " else 1.0 end)::double" if any(at == level for at, _ in weights) else "1.0::double"

    return rf"""with z as (select doc_id, coalesce(lang, '') as lang, coalesce(source, '') as source, lang as lang_, source as source_, greatest(len({WORDS.format("coalesce(text, '')")}), 1)::bigint as n,
        case when regexp_extract(coalesce(source, ''), '([0-9]+)$', 1) = '' then 'other' else (['web', 'books', 'code', 'talk'])[regexp_extract(source, '([0-9]+)$', 1)::int % 4 + 1] end as domain from documents),
    leaf as (select domain, lang, source, sum(n)::bigint as once, {epochs} * sum(n)::bigint as supply from z group by all),
    t as (select domain, sum(supply)::bigint as supply, 0 as root, {weight("domain")} as weight, (select sum(once) from leaf)::bigint as budget from leaf group by domain),
    {_share("t", "top", "root", ["domain"])},
    m as (select l.domain, l.lang, sum(l.supply)::bigint as supply, {weight("lang")} as weight, any_value(top.own) as budget from leaf l join top using (domain) group by l.domain, l.lang),
    {_share("m", "mid", "domain", ["domain", "lang"])},
    q as (select l.domain, l.lang, l.source, l.once, l.supply, {weight("source")} as weight, mid.own as budget from leaf l join mid on mid.domain = l.domain and mid.lang = l.lang),
    {_share("q", "low", "domain, lang", ["domain", "lang", "source"])},
    plan as (select domain, lang, source, once, own as budget, (own // once) as whole, own % once as rest from low where own > 0),
    e as (select *, unnest(generate_series(0, whole)) as epoch from plan join z using (domain, lang, source)),
    o as (select *, coalesce(sum(n) over (partition by domain, lang, source, epoch order by ('0x' || substr(md5('{seed}|' || epoch || '|' || doc_id), 1, 12))::bigint, doc_id, n rows between unbounded preceding and 1 preceding), 0) as at_ from e)
    select doc_id, lang_ as lang, source_ as source, domain, n as n_tokens, epoch::int as epoch, (case when epoch < whole then n else least(n, rest - at_) end)::bigint as taken from o where epoch < whole or at_ < rest"""
