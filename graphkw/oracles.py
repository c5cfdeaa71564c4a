"""DuckDB SQL that checks the registered queries, from building blocks that don't share the plans' shape."""

from __future__ import annotations

import re

from graphkw.evaluation.workloads import MISSPELLINGS

TOKENS = r"regexp_extract_all(lower(coalesce({c}, '')), '[\p{{L}}\p{{N}}]+')"
PARTS = {
    "region": (["r_regionkey"], ["r_name"], []),
    "nation": (["n_nationkey"], ["n_name"], [("n_regionkey", "region")]),
    "customer": (["c_custkey"], ["c_name", "c_mktsegment"], [("c_nationkey", "nation")]),
    "supplier": (["s_suppkey"], ["s_name"], [("s_nationkey", "nation")]),
    "part": (["p_partkey"], ["p_name", "p_brand", "p_type"], []),
    "orders": (["o_orderkey"], ["o_orderpriority", "o_orderstatus"], [("o_custkey", "customer")]),
}
_TITLE, _HOST = "regexp_extract(html, '<title>([^<]*)</title>', 1)", "regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)"
_HREFS = "(select distinct page_id, href, anchor from (select page_id, unnest(regexp_extract_all(html, '<a href=\"([^\"]*)\">[^<]*</a>', 1)) as href, unnest(regexp_extract_all(html, '<a href=\"[^\"]*\">([^<]*)</a>', 1)) as anchor from pages))"
#: resource kinds of the other graphs: rows, keys, text columns, references (column that holds the other's key, kind)
PARTS |= {
    "lineitem": (["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate"], ["l_returnflag", "l_linestatus"], [("l_orderkey", "orders"), ("l_partkey", "part"), ("l_suppkey", "supplier")]),
    "events": (["event_id"], ["event_type", "k"], [("user_id", "customer")]),
    "source": (["source"], ["source"], []),
    "documents": (["doc_id"], ["lang"], [("source", "source")]),
    "line": (["doc_id", "line"], ["text"], [("doc_id", "documents")]),
    "labels": (["doc_id"], ["verdict"], [("doc_id", "documents")]),
    "host": (["host"], ["host"], []),
    "anchor": (["href"], ["anchor"], []),
    "pages": (["page_id"], ["title"], [("host", "host")]),
    "link": (["page_id", "href"], [], [("page_id", "pages"), ("href", "anchor")]),
    "conversation": (["conv_id"], [], []),
    "turn": (["conv_id", "turn"], ["role", "text"], [("conv_id", "conversation"), ("next_turn", "turn")]),
}
#: where the rows of a kind aren't a table's own
ROWS = {
    "events": "(select *, json_extract_string(props, '$.k') as k from events)",
    "source": "(select distinct source from documents where source is not null)",
    "line": "(select doc_id, unnest(string_split(text, chr(10))) as text, unnest(range(len(string_split(text, chr(10))))) as line from documents where text is not null)",
    "labels": "(select *, case when quality = 1 then 'good' else 'poor' end || case when toxic = 1 then ' toxic' else ' harmless' end as verdict from labels)",
    "host": f"(select distinct {_HOST} as host from pages)",
    "anchor": f"(select href, min(anchor) as anchor from {_HREFS} group by href)",
    "pages": f"(select page_id, {_HOST} as host, {_TITLE} as title from pages)",
    "link": f"(select distinct page_id, href from {_HREFS})",
    "conversation": "(select distinct conv_id from conversations)",
    "turn": "(select c.*, n.next_turn from conversations c left join (select conv_id, turn - 1 as turn, conv_id || ':' || turn as next_turn from conversations) n on n.conv_id = c.conv_id and n.turn = c.turn)",
}
GRAPHS = {
    "geo": ["region", "nation", "customer", "supplier"],
    "retail": ["region", "nation", "customer", "supplier", "part", "orders"],
    "retail_lines": ["region", "nation", "customer", "supplier", "part", "orders", "lineitem"],
    "activity": ["nation", "customer", "events"],
    "corpus": ["source", "documents", "line", "labels"],
    "web": ["host", "anchor", "pages", "link"],
    "dialog": ["conversation", "turn"],
}
#: graphs that name a kind's parts otherwise
CHANGED = {("activity", "nation"): (["n_nationkey"], ["n_name"], []), ("activity", "customer"): (["c_custkey"], ["c_mktsegment"], [("c_nationkey", "nation")])}


def _parts(graph: str):
    for t in GRAPHS[graph]:
        keys, texts, refs = CHANGED.get((graph, t), PARTS[t])
        yield t, ROWS.get(t, t), f"'{t}:' || " + " || ':' || ".join(keys), texts, refs


def node_counts(graph: str) -> str:
    """A query of (graph, part, kind, n): nodes and edges by kind."""
    out = []
    for t, rows, _, texts, refs in _parts(graph):
        out.append(f"select 'nodes' as part, 'R' as kind, count(*) as n from {rows} x")
        for c in texts:
            out += [f"select '{part}', 'A', count(*) from {rows} x where len({tokens(c)}) > 0" for part in ("nodes", "edges")]
        out += [f"select 'edges', 'R', count({c}) from {rows} x" for c, _ in refs]
    return f"select '{graph}' as graph, part, kind, sum(n)::bigint as n from (" + " union all ".join(out) + ") group by part, kind having sum(n) > 0"


def dangling(graph: str) -> str:
    """A query of (graph, src, dst): relation edges that end nowhere."""
    nodes = " union all ".join(f"select {key} as id from {rows} x" for _, rows, key, _, _ in _parts(graph))
    edges = " union all ".join(f"select {key} as src, '{to}:' || {c} as dst from {rows} x where {c} is not null" for _, rows, key, _, refs in _parts(graph) for c, to in refs)
    return f"select '{graph}' as graph, src, dst from ({edges}) where dst not in (select id from ({nodes}) where id is not null)"


def tokens(c: str) -> str:
    return TOKENS.format(c=c)


def values_of(graph: str) -> str:
    """CTE vals(node_id, owner, tbl, attr, label)."""
    rows = []
    for t, source, owner, texts, _ in _parts(graph):
        rows += [f"select {owner} || '.{c}' as node_id, {owner} as owner, '{t}' as tbl, '{c}' as attr, {c} as label from {source} x where len({tokens(c)}) > 0" for c in texts]
    return "vals as (" + " union all ".join(rows) + ")"


def relations_of(graph: str) -> str:
    rows = [f"select {key} as src, '{k}:' || {c} as dst, 'R' as kind, '{c}' as label from {source} x where {c} is not null" for _, source, key, _, refs in _parts(graph) for c, k in refs]
    return "rel as (" + " union all ".join(rows) + ")"


def occurrences(source: str = "vals", column: str = "label", longest: int = 3) -> str:
    """CTEs tok(node_id, ws) and occ(node_id, seg, seg_len, n)."""
    lists = ", ".join(f"list_transform(range(1, len(ws) - {k - 2}), lambda i: array_to_string(list_sort(ws[i:i + {k - 1}]), ' '))" for k in range(1, longest + 1))
    return (
        f"tok as (select node_id, {tokens(column)} as ws from {source}), "
        f"occ as (select node_id, seg, len(string_split(seg, ' ')) as seg_len, count(*) as n from (select node_id, unnest(flatten([{lists}])) as seg from tok) group by all)"
    )


def hops(d: int) -> str:
    """CTEs one(a, b) and near(a, b, hops) over all nodes by walking edges."""
    return (
        "one as (select src as a, dst as b from (select owner as src, node_id as dst from vals union all select src, dst from rel) union select dst, src from (select owner as src, node_id as dst from vals union all select src, dst from rel)), "
        f"walk(a, b, hops) as (select a, b, 1 from one union select walk.a, one.b, walk.hops + 1 from walk join one on walk.b = one.a where walk.hops < {d}), "
        "near as (select a, b, min(hops) as hops from walk where a <> b group by a, b), "
        "vnear as (select * from near where a in (select node_id from vals) and b in (select node_id from vals))"
    )


COUNTS = "seg_counts as (select seg, seg_len, sum(n)::bigint as cnt from occ group by seg, seg_len), vocab as (select seg as token, sum(n)::bigint as cnt, count(*) as n_nodes from occ where seg_len = 1 group by seg)"
def connections(n: int = 2) -> str:
    """CTE conn for contexts of ``n`` tokens (1 or 2)."""
    single = f"select l.p as prev, l.p_len as prev_len, o.seg, o.seg_len, sum(o.n)::bigint as cnt from linked l join occ o using (node_id) where l.p_len + o.seg_len <= {n + 1} group by all"
    double = (
        " union all select x.p || '|' || y.p, x.p_len + y.p_len, o.seg, o.seg_len, sum(o.n)::bigint from linked x join linked y on x.node_id = y.node_id and x.p < y.p join occ o on o.node_id = x.node_id "
        "where x.p_len + y.p_len <= 2 and o.seg_len = 1 group by all"
    )
    return "conn as (" + single + (double if n > 1 else "") + ")"


def transitions(n: int = 2) -> str:
    """CTEs trans and totals for contexts of ``n`` tokens (1 or 2)."""
    again = " union all select prev || '>' || prev, seg, cnt from conn where seg_len = 1 and prev_len = 1" if n > 1 else ""
    return (
        f"longer as (select * from (select '' as prev, 0 as prev_len, seg, seg_len, cnt from seg_counts where seg_len >= 2 union all select prev, prev_len, seg, seg_len, cnt from conn where seg_len >= 2) where prev_len + seg_len - 1 <= {n}), "
        "joins as (select prev || '>' || array_to_string(ws[1:spot - 1] || ws[spot + 1:len(ws)], ' ') as ctx, token, cnt from "
        "(select *, list_position(ws, token) as spot from (select *, unnest(list_distinct(ws)) as token from (select *, string_split(seg, ' ') as ws from longer)))), "
        "cuts as (select case when contains(prev, '|') then string_split(prev, '|')[1] else '' end || '>' || case when contains(prev, '|') then string_split(prev, '|')[2] else prev end as ctx, seg as token, cnt from conn where seg_len = 1 "
        f"union all select string_split(prev, '|')[2] || '>' || string_split(prev, '|')[1], seg, cnt from conn where seg_len = 1 and contains(prev, '|'){again}), "
        "trans as (select coalesce(j.ctx, c.ctx) as ctx, coalesce(j.token, c.token) as token, coalesce(j.cnt, 0) as join_cnt, coalesce(c.cnt, 0) as cut_cnt from joins j full join cuts c on j.ctx = c.ctx and j.token = c.token), "
        "totals as (select ctx, sum(join_cnt + cut_cnt)::bigint as total from trans group by ctx)"
    )


def links(longest: int = 2) -> str:
    return f"linked as (select distinct v.a as node_id, o.seg as p, o.seg_len as p_len from vnear v join occ o on v.b = o.node_id where o.seg_len <= {longest})"


LINKS, CONNECTIONS, TRANSITIONS = links(), connections(), transitions()


def _pick(source: str, key: str, first: int, count: int, *labels: str, stride: int = 1) -> str:
    words = [tokens(c) for c in labels]
    text = "array_to_string(" + " || ".join(words) + ", ' ')"
    target = " || '/' || ".join(f"array_to_string({w}, '+')" for w in words)
    return (
        f"select ({first} + ({key} - low) // width)::bigint as query_id, {text} as text, {target} as target from (select *, min({key}) over () as low, "
        f"greatest(1, ((max({key}) over () - min({key}) over ()) // {stride} + 1) // {count}) * {stride} as width from {source}) where ({key} - low) % width = 0 and {key} - low < width * {count}"
    )


def clean(graph: str = "geo", count: int = 50) -> str:
    """CTE clean_q(query_id, text, target)."""
    s, h = count // 5, count // 5 // 2
    fk = "(select * from customer join nation on c_nationkey = n_nationkey)"
    a, b = ("(select * from part)", "p_partkey"), ("(select * from orders join customer on o_custkey = c_custkey)", "o_orderkey")
    first = [_pick("region", "r_regionkey", 0, h, "r_name"), _pick("supplier", "s_suppkey", h, s - h, "s_name")] if graph == "geo" else [_pick(*a, 0, s, "p_brand", "p_name")]
    second = _pick("(select * from nation join region on n_regionkey = r_regionkey)", "n_nationkey", s, s, "n_name", "r_name") if graph == "geo" else _pick(*b, s, s, "o_orderpriority", "c_name")
    third = f"(select * from {fk} where c_custkey % 3 = 1)"
    rest = [_pick(fk, "c_custkey", 2 * s, s, "c_name", "n_name"), _pick("customer", "c_custkey", 3 * s, s, "c_mktsegment", "c_name"), _pick(third, "c_custkey", 4 * s, count - 4 * s, "c_mktsegment", "c_name", "n_name", stride=3)]
    return "clean_q as (" + " union all ".join([*first, second, *rest]) + ")"


def clean_web(count: int = 50) -> str:
    """CTE clean_q of the pages graph."""
    h = count // 2
    rich = f"(select page_id, {tokens(_TITLE)} as ws, {tokens(_HOST)} as hs from pages where len({tokens(_TITLE)}) >= 3)"
    two, host = "array_to_string(ws[2:3], ' ')", "array_to_string(hs[greatest(1, len(hs) - 1):len(hs)], ' ')"
    return "clean_q as (" + _pick(rich, "page_id", 0, h, two) + " union all " + _pick(f"(select * from {rich} where page_id % 2 = 1)", "page_id", h, count - h, "ws[1]", host, stride=2) + ")"


def variant(name: str) -> str:
    """CTE queries from clean_q."""
    if name == "clean":
        return "queries as (select * from clean_q)"
    words = "(select query_id, target, unnest(string_split(text, ' ')) as q, generate_subscripts(string_split(text, ' '), 1) as pos from clean_q)"
    if name == "rule":
        pairs = ", ".join(f"('{a}', '{b}')" for a, b in MISSPELLINGS)
        return f"queries as (select query_id, string_agg(coalesce(wrong, q), ' ' order by pos) as text, any_value(target) as target from {words} left join (values {pairs}) m(correct, wrong) on q = correct group by query_id)"
    edit = (
        "case when length(q) <= 4 then q when (query_id * 7 + pos) % 3 = 0 then substr(q, 1, pl) || letter || substr(q, pl + 1) "
        "when (query_id * 7 + pos) % 3 = 1 then substr(q, 1, pl) || substr(q, pl + 2) else substr(q, 1, pl) || letter || substr(q, pl + 2) end"
    )
    return f"queries as (select query_id, string_agg({edit}, ' ' order by pos) as text, any_value(target) as target from (select *, ((query_id * 13 + pos * 5) % length(q))::int as pl, chr((97 + (query_id + pos) % 26)::int) as letter from {words}) group by query_id)"


LEXICON = (
    "lex as (select * from (values ('small','little'),('large','big'),('purchase','buy'),('error','failure'),('signup','register'),('automobile','car'),('furniture','furnishing'),('household','home'),('new','recent'),('ring','circle'),"
    "('little','small'),('big','large'),('buy','purchase'),('failure','error'),('register','signup'),('car','automobile'),('furnishing','furniture'),('home','household'),('recent','new'),('circle','ring')) l(term, related))"
)


def edits(a: str, b: str) -> str:
    """Edit distance in characters. DuckDB counts bytes, so letters beyond ASCII are first replaced by capitals, which tokens don't have."""
    one = lambda x: f"translate({x}, 'ñóáéíúüöäßèêçàùîôâûëïœæ', 'ABCDEFGHIJKLMNOPQRSTUVW')"
    return f"levenshtein({one(a)}, {one(b)})"


def candidates(m: int, eta: float = 1.0) -> str:
    """CTEs qt and cands(query_id, pos, n, q, token, cnt, dist, log_p, rank)."""
    return (
        f"qt as (select query_id, unnest(ws) as q, generate_subscripts(ws, 1) as pos, len(ws) as n from (select query_id, {tokens('text')} as ws from queries)), "
        f"pairs as (select w.q, v.token, v.cnt, {edits('w.q', 'v.token')} as e from (select distinct q from qt) w, vocab v), "
        "known as (select q, token, cnt, case when e <= 2 and related is not null then least(e, 1) when e <= 2 then e else 1 end::double as dist from pairs left join lex on q = term and token = related where e <= 2 or related is not null), "
        f"ranked as (select * from (select *, row_number() over (partition by q order by dist, cnt desc, token) as rank from known) where rank <= {m}), "
        f"cands as (select qt.query_id, qt.pos, qt.n, r.*, -{eta} * dist - ln(sum(exp(-{eta} * dist)) over (partition by qt.query_id, qt.pos)) as log_p from qt join ranked r on qt.q = r.q)"
    )


def _columns(graph: str, d: int, connected: bool, n: int = 2) -> list[str]:
    base = [values_of(graph), occurrences(longest=n + 1), COUNTS]
    return base + ([relations_of(graph), hops(d), links(n), connections(n), transitions(n)] if connected else [])


def rewrites(mode: str, graph: str = "geo", *, d: int = 3, m: int = 10, k: int = 10, eta: float = 1.0, beta: float = 0.33, norm: str = "vocabulary", query_set: str = "clean", count: int = 50, n: int = 2, gamma: float = 0.0, queries: list[str] | None = None) -> list[str]:
    """CTEs that end in rw(query_id, rank, rewrite, score): all rewrites by recursion, then ranked; no pruning. ``n``: tokens of a context (1 or 2)."""
    connected = mode != "text"
    if mode == "connected_plain":
        beta = 0.0
    opened = "array_to_string(list_sort(string_split(string_split(pattern, '/')[-1], '+')), ' ')"
    closed = "case when contains(pattern, '/') then string_split(pattern, '/')[1] else '' end"
    longer = "a.pattern || x.action || c.token"
    cut_ = f"case when len(string_split(replace({longer}, '/', '+'), '+')) > {n} then regexp_replace({longer}, '^[^+/]+[+/]', '') else {longer} end"
    if connected:
        look = "join trans t on t.ctx = a.closed || '>' || a.opened and t.token = c.token join totals s on s.ctx = t.ctx"
        count_, total = "case when x.action = '+' then t.join_cnt else t.cut_cnt end", "s.total"
    else:
        look = "left join seg_counts t on t.seg = array_to_string(list_sort(string_split(a.opened, ' ') || [c.token]), ' ') cross join (select sum(cnt) as total from vocab) s"
        count_, total = "case when x.action = '+' then coalesce(t.cnt, 0) else greatest(c.cnt - coalesce(t.cnt, 0), 0) end", "s.total"
    length = "case when x.action = '+' then a.open_len + 1 else 1 end"
    return [
        *_columns(graph, d, connected, n), *([clean(graph, count), variant(query_set)] if queries is None else queries), LEXICON, candidates(m, eta),
        "beam(query_id, n, pos, pattern, open_len, rewrite, score) as (select query_id, n::int, 1, token, 1, token, log_p + ln(cnt / (select sum(cnt) from vocab)) from cands where pos = 1 union all "
        f"select a.query_id, a.n, a.pos + 1, {cut_}, {length}, a.rewrite || x.action || c.token, a.score + c.log_p + ln({count_} / {total}) + {beta} * ({length}) - {gamma} * (case when x.action = '/' then 1 else 0 end) "
        f"from (select *, {opened} as opened, {closed} as closed from beam where pos < n) a join cands c on c.query_id = a.query_id and c.pos = a.pos + 1 {look} cross join (values ('+'), ('/')) x(action) where {count_} > 0)",
        f"rw as (select query_id, row_number() over (partition by query_id order by round(score, 9) desc, rewrite)::int as rank, rewrite, score from beam where pos = n qualify rank <= {k})",
    ]


def holistic(graph: str = "geo", m: int = 10, k: int = 10, query_set: str = "clean", count: int = 50) -> list[str]:
    """CTEs that end in hw(query_id, rank, rewrite, score): all segmentations with segments of at most three tokens."""
    seg = "array_to_string(list_sort(ws), ' ')"
    return [
        *_columns(graph, 3, False), clean(graph, count), variant(query_set), LEXICON, candidates(m),
        "weights as (select seg, seg_len, max(n) * ln(1 + (select count(distinct node_id) from occ) / count(*)) as w from occ group by seg, seg_len)",
        "chain(query_id, n, i, j, ws, total) as (select query_id, n, pos, pos, [token], dist from cands union all select c.query_id, c.n, c.i, c.j + 1, list_append(c.ws, x.token), c.total + x.dist from chain c join cands x on x.query_id = c.query_id and x.pos = c.j + 1 where len(c.ws) < 3)",
        f"segs as (select query_id, n, i, j, array_to_string(ws, '+') as part, w * exp(-total) * len(ws) as score from (select *, {seg} as s from chain) join weights on s = seg)",
        "parts(query_id, n, j, rewrite, score) as (select query_id, n, j, part, score from segs where i = 1 union all select p.query_id, p.n, s.j, p.rewrite || '/' || s.part, p.score + s.score from (select * from parts where j < n qualify row_number() over (partition by query_id, j order by round(score, 9) desc, rewrite) <= 1000000) p join segs s on s.query_id = p.query_id and s.i = p.j + 1)",
        f"hw as (select query_id, row_number() over (partition by query_id order by round(score, 9) desc, rewrite)::int as rank, rewrite, score from parts where j = n qualify rank <= {k})",
    ]


def sql(ctes: list[str], select: str) -> str:
    return "with recursive " + ",\n".join(ctes) + "\n" + select


def canonical(segments: str) -> str:
    return f"list_transform(string_split({segments}, '/'), lambda s: array_to_string(list_sort(string_split(s, '+')), ' '))"


def answers(source: str, limit: int = 300, most: int = 3, key: str = "query_id") -> list[str]:
    """CTEs that end in found(key, elements, tfidf, length), for ``source(key, rewrite)`` and up to ``most`` segments: a join of all match lists, each pair within reach."""
    keys = [k.strip() for k in key.split(",")]
    own = ", ".join("c." + k for k in keys)
    # one step for each segment, so that only elements within reach of those before are ever paired
    steps = [f"chain1 as materialized (select {own}, c.n, c.node_id as e1, c.tfidf, 0 as length from match c where c.k = 1)"]
    for i in range(2, most + 1):
        same = " and ".join(f"m.{k} = c.{k}" for k in keys)
        held = ", ".join(f"c.e{j}" for j in range(1, i))
        steps.append(f"chain{i}{'_1' if i > 2 else ''} as materialized (select {own}, c.n, {held}, m.node_id as e{i}, c.tfidf + m.tfidf as tfidf, c.length + d.hops as length from chain{i - 1} c join match m on {same} and m.k = {i} join dist d on d.a = c.e1 and d.b = m.node_id where c.n >= {i})")
        for j in range(2, i):  # one join at a time: several on one node would be paired with each other
            steps.append(f"chain{i}{f'_{j}' if j < i - 1 else ''} as materialized (select {own}, c.n, {held}, c.e{i}, c.tfidf, c.length + d.hops as length from chain{i}_{j - 1} c join dist d on d.a = c.e{j} and d.b = c.e{i})")
    found = [f"select {key}, [{', '.join(f'e{j}' for j in range(1, i + 1))}] as elements, tfidf, length from chain{i} where n = {i}" for i in range(1, most + 1)]
    return [
        f"parts_ as (select {key}, unnest(ss) as seg, generate_subscripts(ss, 1) as k, len(ss) as n from (select {key}, {canonical('rewrite')} as ss from {source}))",
        "idf as (select seg, count(*) as df from occ group by seg)",
        f"hits as materialized (select * from (select o.seg, o.node_id, o.n * ln(1 + (select count(distinct node_id) from occ) / df) as tfidf from occ o join idf using (seg) where o.seg in (select seg from parts_)) qualify row_number() over (partition by seg order by round(tfidf, 9) desc, node_id) <= {limit})",
        f"match as materialized (select {', '.join('p.' + k for k in keys)}, p.k, p.n, h.node_id, h.tfidf from parts_ p join hits h using (seg))",
        "dist as materialized (select a, b, hops from vnear where a in (select node_id from hits) and b in (select node_id from hits) union all select distinct node_id, node_id, 0 from hits)",
        *steps,
        "found as (" + " union all ".join(found) + ")",
    ]


#: ranked(query_id, rank, elements, score): the answers in found by proximity and tf-idf
RANKED = "ranked_ as (select query_id, elements, tfidf / (1 + length) as score, row_number() over (partition by query_id order by round(tfidf / (1 + length), 9) desc, array_to_string(elements, ','))::int as rank from found)"


def best_of(rewriter: str, query_set: str = "clean") -> list[str]:
    """CTEs that end in best(query_id, rewrite): the best rewrite of each query, or the query as it is where there is none."""
    raw = f"select query_id, array_to_string({tokens('text')}, '/') as rewrite from queries"
    graph = [relations_of("geo"), hops(3)]
    if rewriter == "raw":
        return [values_of("geo"), occurrences(), COUNTS, *graph, clean(), variant(query_set), f"best as ({raw})"]
    ctes, table = (holistic(query_set=query_set), "hw") if rewriter == "holistic" else (rewrites(rewriter, query_set=query_set), "rw")
    more = [] if rewriter.startswith("connected") else graph
    return [*ctes, *more, f"best as (select query_id, rewrite from {table} where rank = 1 union all {raw} where query_id not in (select query_id from {table}))"]


#: shares(k, precision, recall) of ranked_ against good(query_id, nodes)
SHARES = (
    "sets_ as (select query_id, rank, array_to_string(list_sort(list_distinct(elements)), ',') as nodes from ranked_), ks as (select unnest([1, 5, 10]) as k), "
    "top_ as (select distinct k, query_id, nodes from sets_, ks where rank <= k), "
    "prec as (select k, query_id, avg(case when g.nodes is null then 0.0 else 1.0 end) as p from top_ t left join good g using (query_id, nodes) group by k, query_id), "
    "rec as (select k, g.query_id, avg(case when t.nodes is null then 0.0 else 1.0 end) as r from ks cross join good g left join top_ t using (k, query_id, nodes) group by k, g.query_id)"
)


def good() -> list[str]:
    """CTE good(query_id, nodes): the answers of all targets, without limits; needs vnear, occ and clean_q."""
    judged = answers("targets_", 2**31 - 1)
    names = ("parts_", "idf", "hits", "match", "dist", "found", *(f"chain{i}" for i in range(1, 4)), "chain3_1")
    renamed = []
    for c in judged:
        for n in names:
            c = re.sub(rf"\b{n}\b", f"j_{n}", c)
        renamed.append(c)
    return ["targets_ as (select query_id, target as rewrite from clean_q)", *renamed, "good as (select distinct query_id, array_to_string(list_sort(list_distinct(elements)), ',') as nodes from j_found)"]


#: CTEs of one run; in a query of many runs each has its own
_OF_RUN = ("queries", "qt", "pairs", "known", "ranked", "cands", "beam", "rw", "hw", "weights", "chain", "segs", "parts", "ranks")
_ONCE = ("seg_counts", "vocab", "occ", "near", "vnear", "linked", "conn", "trans", "totals")


def many(graph: str, runs: list[tuple[str, str, dict]], ranks: str, select: str) -> str:
    """A union of ``select`` (with {n}, the run's number, after the names of its CTEs) over runs (model, query set, parameters).

    What all runs share, up to the transition index, is computed once.
    """
    connected = any(m.startswith("connected") for m, _, _ in runs)
    base = [*_columns(graph, 3, connected), clean(graph)]
    shared = [re.sub(rf"\b({'|'.join(_ONCE)}) as \(", r"\1 as materialized (", c) for c in base] + [LEXICON]
    ctes = []
    for i, (model, variant_, params) in enumerate(runs):
        whole = holistic(graph, query_set=variant_, **params) if model == "holistic" else rewrites(model, graph, query_set=variant_, **params)
        own = [c for c in whole if c not in base and c != LEXICON]
        # the model's own shared parts are those of the base
        own = own[next(k for k, c in enumerate(own) if c.startswith("queries as")) :]
        ctes += [re.sub(rf"\b({'|'.join(_OF_RUN)})\b", rf"\1_{i}", c) for c in [*own, ranks.format(t="hw" if model == "holistic" else "rw")]]
    return sql([*shared, *ctes], " union all ".join(select(i, *run) for i, run in enumerate(runs)))
