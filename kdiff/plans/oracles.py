"""DuckDB statements that answer the registered queries from their definitions."""

from __future__ import annotations

EVENTS = "select user_id as doc_id, string_agg(substr(event_type, 1, 1), '' order by ts, event_id) as seq from events group by user_id"
FLAGS = (
    "select l_suppkey::bigint as doc_id, string_agg(substr('abcdef', (instr('ANR', l_returnflag) - 1) * 2 + instr('FO', l_linestatus), 1), '' order by l_orderkey, l_linenumber, l_returnflag, l_linestatus) as seq "
    "from lineitem group by l_suppkey"
)
SIGNS = (
    "select vec_id as doc_id, string_agg(case when embedding[2 * i + 1] >= 0 then case when embedding[2 * i + 2] >= 0 then 'a' else 'c' end when embedding[2 * i + 2] >= 0 then 'g' else 't' end, '' order by i) as seq "
    "from embeddings, range(32) r(i) group by vec_id"
)
DOC27 = "select doc_id, regexp_replace(lower(text), '[^a-z ]', '', 'g') as seq from documents"
DOC4 = "select doc_id, translate(regexp_replace(lower(text), '[^a-z ]', '', 'g'), 'abcdefghijklmnopqrstuvwxyz ', 'acgtacgtacgtacgtacgtacgtacg') as seq from documents"


def values(rows) -> str:
    return "(values " + ", ".join(f"({i}::bigint, '{x}')" for i, x in rows) + ") p(pattern_id, x)"


def pairs(corpus: str, patterns: str, k: int) -> str:
    """Common table expressions up to h: every interval within k of a pattern."""
    return f"""with c as ({corpus}), p as (select * from {patterns}),
    s as (select doc_id, seq, unnest(generate_series(1, length(seq))) as st from c where length(seq) > 0),
    w as (select doc_id, pattern_id, x, seq, st, unnest(generate_series(greatest(length(x) - {k}, 1), length(x) + {k})) as len from s, p),
    h as (select doc_id, pattern_id, st, st + len - 1 as en, levenshtein(x, substr(seq, st, len)) as dist from w where st + len - 1 <= length(seq) and levenshtein(x, substr(seq, st, len)) <= {k})"""


def all_pairs(corpus: str, patterns: str, k: int) -> str:
    return pairs(corpus, patterns, k) + ' select doc_id, pattern_id, st::bigint as "start", en::bigint as "end", dist::bigint as distance from h'


def ends(corpus: str, patterns: str, k: int) -> str:
    return pairs(corpus, patterns, k) + ' select doc_id, pattern_id, en::bigint as "end", min(dist)::bigint as distance from h group by all'


def end_places(corpus: str, patterns: str, k: int) -> str:
    return pairs(corpus, patterns, k) + ' select distinct doc_id, pattern_id, en::bigint as "end" from h'


def best(corpus: str, patterns: str, k: int) -> str:
    return pairs(corpus, patterns, k) + """, b as (select *, min(dist) over (partition by doc_id, pattern_id, en) as least from h)
    select doc_id, pattern_id, max(st)::bigint as "start", en::bigint as "end", dist::bigint as distance from b where dist = least group by doc_id, pattern_id, en, dist"""


#: The minimal ones among the intervals h, as m.
REDUCED = """e as (select doc_id, pattern_id, en, max(st) as st from h group by all),
    r as (select *, max(st) over (partition by doc_id, pattern_id order by en rows between unbounded preceding and 1 preceding) as pm from e),
    m as (select doc_id, pattern_id, r.st::bigint as "start", r.en::bigint as "end", h.dist::bigint as distance from r join h using (doc_id, pattern_id, st, en) where pm is null or pm < r.st)"""


def minimal_parts(corpus: str, patterns: str, k: int) -> str:
    """Common table expressions up to m: the minimal intervals."""
    return f"{pairs(corpus, patterns, k)}, {REDUCED}"


def near_pairs(corpus: str, patterns: str, k: int, rare: bool = False) -> str:
    """Like ``pairs``, for large texts: k + 1 pieces, one of which an interval holds unchanged, name the intervals to compare.

    At such a piece's place the pattern's own length of text is within 2k, which leaves few places. Pieces of few lengths
    join the texts' grams; ``rare`` ones of many lengths are sought in whole texts first.
    """
    if rare:
        places = "g0 as (select doc_id, seq, pattern_id, x, len, off, piece, unnest(generate_series(1, length(seq) - length(piece) + 1)) as st from c, q where contains(seq, piece)), f as (select distinct doc_id, pattern_id, x, len, st - off as at_ from g0 where substr(seq, st, length(piece)) = piece)"
    else:
        places = "z as (select distinct length(piece) as size from q), g0 as (select doc_id, seq, size, unnest(generate_series(1, length(seq) - size + 1)) as st from c, z where length(seq) >= size), f as (select distinct doc_id, pattern_id, x, len, st - off as at_ from (select doc_id, st, substr(seq, st, size) as piece from g0) join q using (piece))"
    return f"""with c as ({corpus}), p as (select * from {patterns}), n as (select *, length(x) as len, unnest(generate_series(0, {k})) as i from p),
    q as (select pattern_id, x, len, i * len // {k + 1} as off, substr(x, i * len // {k + 1} + 1, (i + 1) * len // {k + 1} - i * len // {k + 1}) as piece from n),
    {places},
    f2 as (select f.* from f join c using (doc_id) where at_ < 1 or at_ + len - 1 > length(seq) or levenshtein(x, substr(seq, at_, len)) <= {2 * k}),
    w0 as (select distinct doc_id, pattern_id, x, len, st from (select *, unnest(generate_series(at_ - {k}, at_ + {k})) as st from f2) where st >= 1),
    w as (select doc_id, pattern_id, x, st, unnest(generate_series(greatest(len - {k}, 1), len + {k})) as size from w0),
    h as (select doc_id, pattern_id, st, st + size - 1 as en, levenshtein(x, substr(seq, st, size)) as dist from w join c using (doc_id) where st + size - 1 <= length(seq) and levenshtein(x, substr(seq, st, size)) <= {k})"""


def reads(corpus: str, length: int, errors: int, letters: str, n: int, seed: int = 1) -> str:
    """(pattern_id, x) of the simulated reads of a corpus."""
    from kdiff.sources.reads import read_truth_sql

    made = read_truth_sql("rc", length, errors, seed, letters, n)
    return f"(with rc as ({corpus}), {made.removeprefix('with ')})"


def hit_counts(corpus: str, patterns: str, dataset: str, m: int, methods: dict[int, list[str]]) -> str:
    """(dataset, method, m, k, hits): the number of minimal intervals for each k and its methods."""
    each = [
        f"select '{dataset}' as dataset, unnest([{', '.join(map(repr, names))}]) as method, {m}::bigint as m, {k}::bigint as k, ({near_pairs(corpus, f'{patterns} p', k)}, {REDUCED} select count(*) from m)::bigint as hits"
        for k, names in methods.items()
    ]
    return " union all ".join(each)


def segments(corpus: str, patterns: str, k: int, pieces: int) -> str:
    """One row of the two-step search's counts, from the definitions: pieces, their ends, windows, islands."""
    own = k // pieces
    split = f"""(select row_number() over (order by pattern_id, i)::bigint as pattern_id, piece as x from (select pattern_id, i, substr(x, (i - 1) * length(x) // {pieces} + 1, i * length(x) // {pieces} - (i - 1) * length(x) // {pieces}) as piece
        from (select *, unnest(generate_series(1, {pieces})) as i from {patterns})))"""
    return f"""{near_pairs(corpus, f"{split} p", own)}, o as (select distinct doc_id, pattern_id as piece_id, en from h),
    s as (select row_number() over (order by pattern_id, i)::bigint as piece_id, pattern_id, length(x) as len, i * length(x) // {pieces} as reach from (select *, unnest(generate_series(1, {pieces})) as i from {patterns})),
    v as (select doc_id, s.pattern_id, greatest(en - reach + 1 - {k}, 1) as lo, en - reach + len + {k} as hi from o join s using (piece_id)),
    t as (select *, max(hi) over (partition by doc_id, pattern_id order by lo, hi rows between unbounded preceding and 1 preceding) as top from v),
    u as (select *, sum((top is null or lo > top + 1)::int) over (partition by doc_id, pattern_id order by lo, hi rows between unbounded preceding and current row) as island from t),
    a as (select min(lo) as lo, max(hi) as hi from u group by doc_id, pattern_id, island)
    select {k}::bigint as k, {pieces}::bigint as l, {own}::bigint as k1, (select count(*) from v)::bigint as occurrences, (select round(avg(hi - lo + 1), 1) from v) as mean_window, count(*)::bigint as segments, round(avg(hi - lo + 1), 1) as mean_segment,
        coalesce(sum(hi - lo + 1), 0)::bigint as verified, (select sum(length(seq)) from c)::bigint as symbols from a"""


def tree_nodes(corpus: str, patterns: str, k: int) -> str:
    """Common table expressions up to t: the nodes (pattern_id, path, d, least) of the search tree without pruning.

    A path is read backwards, so it exists where its reverse stands in a text; it goes on while it is no hit and within k.
    """
    column = "[levenshtein(path, substr(reverse(x), 1, i)) for i in generate_series(0, length(x))]"
    return f"""with recursive c as ({corpus}), p as (select * from {patterns}), longest as (select max(length(x)) + {k} as top from p),
    s0 as (select seq, st, unnest(generate_series(1, top)) as size from (select seq, unnest(generate_series(1, length(seq))) as st from c), longest), sub as materialized (select distinct substr(seq, st, size) as text from s0 where st + size - 1 <= length(seq)),
    step as materialized (select right(text, length(text) - 1) as after, left(text, 1) as symbol from sub),
    t as (select pattern_id, x, '' as path, generate_series(0, length(x))::bigint[] as d from p
        union all select pattern_id, x, path, {column}::bigint[] as d from (select t.pattern_id, t.x, t.path || step.symbol as path from t join step on step.after = reverse(t.path) where list_last(t.d) > {k} and list_min(t.d) <= {k} and length(t.path) < length(t.x) + {k}))"""


def minimal(corpus: str, patterns: str, k: int) -> str:
    return minimal_parts(corpus, patterns, k) + " select * from m"


def exact_parts(corpus: str, patterns: str) -> str:
    """Common table expressions up to x: occurrences without errors; texts that lack a pattern are left out first."""
    return f"""with c as ({corpus}), p as (select * from {patterns}), f as (select c.doc_id, seq, pattern_id, x from c, p where contains(seq, x)),
    g as (select *, unnest(generate_series(1, length(seq) - length(x) + 1)) as st from f),
    xs as (select doc_id, pattern_id, st::bigint as "start", (st + length(x) - 1)::bigint as "end", 0::bigint as distance from g where substr(seq, st, length(x)) = x)"""


def phrase_patterns(phrases) -> str:
    return f"(select * from {values(phrases)} union all select item_id, regexp_replace(lower(text), '[^a-z ]', '', 'g') from benchmark where length(regexp_replace(lower(text), '[^a-z ]', '', 'g')) > 0)"


def tree_trace(corpus: str, patterns: str, k: int) -> str:
    """Nodes of one pattern's search tree in order of their paths: parent, ranks in all texts, column and fate."""
    return f"""{tree_nodes(corpus, patterns, k)}, g as materialized (select substr(seq, st, top) as s, count(*) as times from (select seq, unnest(generate_series(1, length(seq))) as st from c), longest group by 1),
    o as (select *, reverse(path) as y, row_number() over (order by path) - 1 as node from t),
    r as (select node, 1 + coalesce(sum(times) filter (s < y and left(s, 1) = left(y, 1)), 0) as low, coalesce(sum(times) filter (starts_with(s, y)), 0) as many from o, g group by node)
    select o.node::bigint as node, coalesce(u.node, -1)::bigint as parent, o.path, right(o.path, 1) as symbol, (case when o.path = '' then 1 else low end)::bigint as low_rank,
        (case when o.path = '' then (select sum(length(seq)) + count(*) + 1 from c where length(seq) > 0) else low + many - 1 end)::bigint as high_rank, array_to_string(o.d, ' ') as d,
        case when list_last(o.d) <= {k} then 'hit' when list_min(o.d) > {k} then 'rule 3' when length(o.path) = length(o.x) + {k} then 'rule 4' when not exists (select 1 from o x where x.path <> '' and left(x.path, length(x.path) - 1) = o.path) then 'rule 2' else 'expand' end as fate
    from o join r using (node) left join o u on o.path <> '' and u.path = left(o.path, length(o.path) - 1)"""


def small_examples(corpus: str, x: str, y: str, k: int = 2, size: int = 7) -> str:
    """(doc_id, distance, ends, transformed, place, nodes, kept) of the first symbols of each text, from the definitions."""
    m = len(x)
    column = f"[levenshtein(path, substr(reverse('{x}'), 1, i)) for i in generate_series(0, {m})]"
    return f"""with recursive c as (select doc_id, left(seq, {size}) as t from ({corpus}) where length(seq) > 0), u as materialized (select distinct t from c), l as (select distinct unnest(string_split(t, '')) as ch from u),
    n as (select t, '' as path, generate_series(0, {m})::bigint[] as d from u
        union all select t, path, {column}::bigint[] as d from (select n.t, n.path || ch as path from n, l where contains(n.t, ch || reverse(n.path)) and list_last(n.d) > {k} and list_min(n.d) <= {k} and length(n.path) < {m + k})),
    nc as (select t, count(*) as nodes from n group by t),
    e as (select distinct t, st + len - 1 as en from (select t, st, unnest(generate_series({m - k}, {m + k})) as len from (select t, unnest(generate_series(1, length(t))) as st from u)) where st + len - 1 <= length(t) and levenshtein('{x}', substr(t, st, len)) <= {k}),
    ec as (select t, string_agg(en::varchar, ' ' order by en) as ends from e group by t),
    b as (select t, string_agg(right(r, 1), '' order by r) as transformed from (select t, substr(t || '$', i) || left(t || '$', i - 1) as r from (select t, unnest(generate_series(1, length(t) + 1)) as i from u)) group by t),
    i0 as (select t, max(i) as i from (select t, unnest(generate_series(0, {m})) as i from u) where levenshtein(left(t, 4), left('{x}', i)) <= {k} group by t),
    s as (select t, right(left(t, 4), len) as s, levenshtein(right(left(t, 4), len), left('{x}', i)) as far, len from (select t, i, unnest(generate_series(0, length(left(t, 4)))) as len from i0)),
    kp as (select t, arg_min(s, far * 100 + len) as kept from s group by t)
    select doc_id, levenshtein(t, '{y}')::bigint as distance, coalesce(ends, '') as ends, transformed, instr(t, '{x[:2]}')::bigint as place, nodes::bigint as nodes, coalesce(kept, '') as kept from c join nc using (t) join b using (t) left join ec using (t) left join kp using (t)"""


def letters(corpus: str) -> str:
    """The number of different symbols of a corpus."""
    return f"(select count(distinct ch) from (select unnest(string_split(seq, '')) as ch from ({corpus})) where ch <> '')"


def cost_model(most: int, m: int, sigma: str, pieces: int = 2) -> str:
    """The model's recurrences from one symbol on; a row of the recursion holds all k of one length. ``sigma`` is an expression."""
    ks = f"generate_series(1, {most})"
    return f"""with recursive a as materialized (select {sigma}::double as s), g as (select 1 as m, s, [1.0::double] || [case when k = 1 then 2.0 * s else (2.0 * s - 1) * s ** (k - 1) end for k in {ks}] as v from a
        union all select m + 1, s, [1.0::double] || [v[k + 1] + v[k] + list_sum([(s ** j + (s - 1) * s ** (j - 1)) * v[k - j + 1] for j in generate_series(1, k)]) / k for k in {ks}] from g where m < {m}),
    l as (select unnest({ks}) as k, s, v from g where m = {m}), f as (select k, s, v[k + 1] as gamma, list_sum([v[j + 1] / s ** ({m} - j) for j in generate_series(1, k)]) as leaves from l)
    select k::bigint as k, {m}::bigint as m, s::bigint as sigma, round(log10(gamma), 6) as log10_gamma, round(log10(leaves), 6) as log10_leaf_bound, round(2 * k * log10(s), 6) as log10_node_bound, round(2 * k / {pieces} * log10(s), 6) as log10_pieces_bound,
        round(log10(k) + 2 * k * log10(s), 6) as log10_work_bound, round(log10(k * {m}), 6) as log10_check_bound from f"""
