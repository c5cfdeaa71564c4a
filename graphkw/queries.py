"""The registered queries of the methods, variants, baselines, measures and operators, with the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw import oracles as O
from graphkw.evaluation import cost, examples, metrics, workloads
from graphkw.functions import text as X
from graphkw.operators import candidates as C
from graphkw.operators import holistic, relational, search
from graphkw.operators import rewards as W
from graphkw.operators import rewrite as R
from graphkw.params import RewriteParams
from graphkw.plans import graph as G
from graphkw.plans import index as I
from graphkw.session import materialise
from graphkw.sources import html_links, json_edges, table, triples

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
#: the library's defaults: N = 2, d = 3, m = k = 10, eta = 1, beta = 0.33, 300 matches a segment
P = RewriteParams()


def query(sql: str | None = None):
    def register(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return register


def add(name: str, f, sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql:
        ORACLES[name] = sql


def geo(spark, sf_dir, p: RewriteParams = P, model: str = "connected", **options) -> tuple[G.Graph, I.Index]:
    g = G.of(spark, sf_dir, "geo")
    return g, I.build(g, p, model=model, **options)


def geo_for(spark, sf_dir, queries: list[DataFrame] | None = None, p: RewriteParams = P, most: int | None = None) -> tuple[G.Graph, I.Index]:
    """The connected index for sets of queries (the clean one if none is given): what hubs link isn't paired up but for what they ask."""
    g = G.of(spark, sf_dir, "geo")
    return g, R.for_workload(g, queries or [workloads.clean(spark, sf_dir)], p, most)


# --- graphs and sources ---


@query(O.sql([O.values_of("geo")], "select node_id, tbl, attr, label from vals"))
def graph_nodes_geo(spark, sf_dir):
    return G.of(spark, sf_dir, "geo").values().select("node_id", "tbl", "attr", "label")


@query(O.sql([O.values_of("retail"), O.relations_of("retail")], "select src, dst, kind, label from rel union all select owner, node_id, 'A', attr from vals"))
def graph_edges_retail(spark, sf_dir):
    return G.of(spark, sf_dir, "retail").edges


@query(O.sql([O.values_of("geo"), O.relations_of("geo"), O.hops(1)], "select a, b from one"))
def undirected_edges(spark, sf_dir):
    return G.undirected(G.of(spark, sf_dir, "geo").edges)


@query("select page_id, unnest(regexp_extract_all(html, '<a href=\"([^\"]*)\">[^<]*</a>', 1)) as href, unnest(regexp_extract_all(html, '<a href=\"[^\"]*\">([^<]*)</a>', 1)) as anchor from pages")
def web_links(spark, sf_dir):
    return html_links(table(spark, sf_dir, "pages", ["page_id", "html"]))


@query("select p_partkey::varchar as subject, u.predicate, u.object from part, lateral (values ('p_name', p_name), ('p_brand', p_brand), ('p_type', p_type)) u(predicate, object)")
def triples_part(spark, sf_dir):
    return triples(table(spark, sf_dir, "part"), "p_partkey", ["p_name", "p_brand", "p_type"])


@query("select event_id::varchar as src, json_extract_string(props, '$.k') as dst, 'k' as label from events where json_extract_string(props, '$.k') is not null")
def props_nodes(spark, sf_dir):
    return json_edges(table(spark, sf_dir, "events", ["event_id", "props"]), "event_id", "props", "k int")


@query("select p_partkey, p_name from part where p_size >= 25 and p_type = 'ECONOMY'")
def scan_part(spark, sf_dir):
    return table(spark, sf_dir, "part", ["p_partkey", "p_name"], (F.col("p_size") >= 25) & (F.col("p_type") == "ECONOMY"))


@query(O.sql([O.values_of("geo")], "select owner as node_id, min(tbl) as tbl, array_to_string(list_sort(list(label)), ' | ') as labels from vals group by owner"))
def node_labels(spark, sf_dir):
    g = G.of(spark, sf_dir, "geo")
    return G.labels(g).join(g.nodes.where("kind = 'R'").select("node_id", "tbl"), "node_id")


@query(O.sql([O.values_of("geo"), O.relations_of("geo"), O.hops(1)], "select a, count(*) as degree from one group by a order by degree desc, a limit 10"))
def hub_nodes(spark, sf_dir):
    return G.hubs(G.of(spark, sf_dir, "geo").edges, 10)


@query("select conv_id, turn, lead(turn) over (partition by conv_id order by turn) as next_turn from conversations qualify next_turn is not null")
def turn_edges(spark, sf_dir):
    return G.conversations_in_order(spark, sf_dir)


for _d in (1, 2, 3):
    for _s in ("matrix", "square", "resource"):
        add(f"reach_geo_d{_d}_{_s}", lambda spark, sf_dir, d=_d, s=_s: G.reach(G.of(spark, sf_dir, "geo"), d, strategy=s), O.sql([O.values_of("geo"), O.relations_of("geo"), O.hops(_d)], "select a, b, hops from near"))
add("reach_geo_d4", lambda spark, sf_dir: G.reach(G.of(spark, sf_dir, "geo"), 4, strategy="resource", values_only=True), O.sql([O.values_of("geo"), O.relations_of("geo"), O.hops(4)], "select a, b, hops from vnear"))
add("reach_retail_d3", lambda spark, sf_dir: G.reach(G.of(spark, sf_dir, "retail"), 3, strategy="resource", values_only=True).groupBy("hops").agg(F.count(F.lit(1)).alias("pairs")), O.sql([O.values_of("retail"), O.relations_of("retail"), O.hops(3)], "select hops, count(*) as pairs from vnear group by hops"))



_NAMES = ("geo", "retail", "retail_lines", "activity", "corpus", "web", "dialog")


@query(" union all ".join(O.node_counts(n) for n in _NAMES))
def graph_sizes(spark, sf_dir):
    """Nodes and edges of every known graph, by kind."""
    parts = []
    for name in _NAMES:
        g = G.of(spark, sf_dir, name)
        for what, df in (("nodes", g.nodes), ("edges", g.edges)):
            parts.append(df.groupBy("kind").agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("graph"), F.lit(what).alias("part"), "kind", "n"))
    return relational.union_all(parts)


@query(" union all ".join(O.dangling(n) for n in _NAMES))
def graph_dangling(spark, sf_dir):
    """Relation edges of the graphs that end nowhere; none is expected."""
    return relational.union_all([G.dangling(G.of(spark, sf_dir, n)).select(F.lit(n).alias("graph"), "src", "dst") for n in _NAMES])


# --- token and segment indexes ---

for _g in ("geo", "retail"):
    add(f"vocabulary_{_g}", lambda spark, sf_dir, g=_g: I.vocabulary(I.token_rows(G.of(spark, sf_dir, g).values())), O.sql([O.values_of(_g), O.occurrences(), O.COUNTS], "select token, cnt, n_nodes from vocab"))
    add(f"segment_counts_{_g}", lambda spark, sf_dir, g=_g: I.segment_counts(I.occurrences(G.of(spark, sf_dir, g).values(), 2)), O.sql([O.values_of(_g), O.occurrences(), O.COUNTS], "select seg, seg_len, cnt from seg_counts"))


def _plain_nodes(df, key, column):
    return df.select(F.col(key).cast("string").alias("node_id"), F.col(column).alias("label"))


add("vocabulary_corpus", lambda spark, sf_dir: I.vocabulary(I.token_rows(_plain_nodes(table(spark, sf_dir, "documents"), "doc_id", "text"))), O.sql([O.occurrences("(select doc_id as node_id, text as label from documents)", longest=1), O.COUNTS], "select token, cnt, n_nodes from vocab"))
add("segment_counts_dialog", lambda spark, sf_dir: I.segment_counts(I.occurrences(table(spark, sf_dir, "conversations").select(F.concat_ws(":", "conv_id", "turn").alias("node_id"), F.col("text").alias("label")), 2)), O.sql([O.occurrences("(select conv_id || ':' || turn as node_id, text as label from conversations)"), O.COUNTS], "select seg, seg_len, cnt from seg_counts"))
_TITLES = "(select page_id as node_id, regexp_extract(html, '<title>([^<]*)</title>', 1) as label from pages)"
add("segment_counts_web", lambda spark, sf_dir: I.segment_counts(I.occurrences(table(spark, sf_dir, "pages").select(F.col("page_id").cast("string").alias("node_id"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("label")), 2)), O.sql([O.occurrences(_TITLES), O.COUNTS], "select seg, seg_len, cnt from seg_counts"))


@query(O.sql([O.occurrences(_TITLES)], "select h as history, t as token, count(*) as cnt, round(count(*) / sum(count(*)) over (partition by h), 9) as prob from (select unnest(ws[1:len(ws) - 1]) as h, unnest(ws[2:len(ws)]) as t from tok) group by h, t"))
def ngram_mle_web(spark, sf_dir):
    titles = table(spark, sf_dir, "pages").select(F.col("page_id").cast("string").alias("node_id"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("label"))
    return R.ngram_mle(I.token_rows(titles), 2).withColumn("prob", F.round("prob", 9))


@query(O.sql([O.values_of("geo"), O.occurrences()], "select seg, seg_len, round(max(n) * ln(1 + (select count(distinct node_id) from occ) / count(*)), 6) as weight from occ group by seg, seg_len"))
def segment_tfidf(spark, sf_dir):
    return holistic.max_tfidf(I.occurrences(G.of(spark, sf_dir, "geo").values(), 2)).withColumn("weight", F.round("weight", 6))


@query(O.sql([O.values_of("retail"), O.occurrences(), O.COUNTS], "select cnt, segments, ntile(4) over (order by cnt) as quarter, round(percent_rank() over (order by cnt), 6) as share, round(cume_dist() over (order by cnt), 6) as upto from (select cnt, count(*) as segments from seg_counts group by cnt)"))
def segment_ntile(spark, sf_dir):
    """The distribution of segment counts; its windows run over the different counts, not over the segments."""
    s = I.segment_counts(I.occurrences(G.of(spark, sf_dir, "retail").values(), 2)).groupBy("cnt").agg(F.count(F.lit(1)).alias("segments"))
    w = Window.orderBy("cnt")
    return s.select("cnt", "segments", F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("share"), F.round(F.cume_dist().over(w), 6).alias("upto"))


@query(O.sql([O.values_of("retail"), O.occurrences(), O.COUNTS], "select seg, seg_len, cnt from seg_counts order by cnt desc, seg limit 20 offset 5"))
def top_segments(spark, sf_dir):
    return relational.take_ordered(I.segment_counts(I.occurrences(G.of(spark, sf_dir, "retail").values(), 2)), [F.desc("cnt"), F.col("seg")], 20, 5)


@query(O.sql([O.values_of("retail"), O.occurrences()], "select count(distinct seg) as tokens from occ where seg_len = 1"))
def token_df(spark, sf_dir):
    return metrics.distinct_tokens(I.token_rows(G.of(spark, sf_dir, "retail").values()))


@query(O.sql([O.values_of("geo"), O.occurrences()], "select a.node_id, w[1] as first, w[2] as second from (select node_id, unnest(list_transform(range(1, len(ws)), lambda i: [ws[i], ws[i + 1]])) as w from tok) a"))
def bigrams_lead(spark, sf_dir):
    rows = I.token_rows(G.of(spark, sf_dir, "geo").values())
    return rows.select("node_id", F.col("token").alias("first"), F.lead("token").over(Window.partitionBy("node_id").orderBy("pos")).alias("second")).where("second is not null")


# --- connections and transitions ---

_GEO = [O.values_of("geo"), O.relations_of("geo"), O.occurrences(), O.COUNTS, O.hops(3), O.LINKS, O.CONNECTIONS, O.TRANSITIONS]


def _linked_geo(spark, sf_dir):
    """Segment counts, occurrences and linked segments of the geographic graph."""
    g = G.of(spark, sf_dir, "geo")
    occ = materialise(I.occurrences(g.values(), 2))
    return I.segment_counts(occ), occ, materialise(I.linked(occ, G.reach(g, 3, strategy="resource", values_only=True), 2))


def _connections(spark, sf_dir, name, strategy="resource"):
    g = G.of(spark, sf_dir, name)
    occ = I.occurrences(g.values(), 2)
    if strategy == "witness":
        near = G.linked_by_witness(occ.where("seg_len <= 2"), g.edges, 3).select("node_id", F.col("seg").alias("p"), F.size(F.split("seg", " ")).alias("p_len"))
    else:
        near = I.linked(occ, G.reach(g, 3, strategy=strategy, values_only=True), 2)
    return I.connections(occ, near, 2)


add("connections_geo", lambda spark, sf_dir: _connections(spark, sf_dir, "geo"), O.sql(_GEO, "select * from conn"))
add("connections_geo_witness", lambda spark, sf_dir: _connections(spark, sf_dir, "geo", "witness"), O.sql(_GEO, "select * from conn"))
add("connections_2", lambda spark, sf_dir: _connections(spark, sf_dir, "geo").where("prev like '%|%'"), O.sql(_GEO, "select * from conn where contains(prev, '|')"))
add("conn_transitions_geo", lambda spark, sf_dir: I.direct_transitions(*_linked_geo(spark, sf_dir), 2), O.sql(_GEO, "select * from trans"))
add("context_totals_geo", lambda spark, sf_dir: I.direct_totals(*_linked_geo(spark, sf_dir), 2), O.sql(_GEO, "select * from totals"))


@query(O.sql(_GEO, "select a.seg as prev, (select count(*) from seg_counts where seg_len = 1) - count(distinct c.seg) as tokens from seg_counts a left join conn c on c.prev = a.seg and c.prev_len = 1 and c.seg_len = 1 where a.seg_len = 1 group by a.seg"))
def unlinked_tokens(spark, sf_dir):
    """For every token, with how many tokens it is never linked."""
    return I.unlinked(I.segment_counts(I.occurrences(G.of(spark, sf_dir, "geo").values(), 2)), _connections(spark, sf_dir, "geo"))


@query(O.sql([*_GEO, O.clean()], "select a.seg as prev, b.seg from (select distinct unnest(string_split(text, ' ')) as seg from clean_q) a semi join seg_counts s on s.seg = a.seg cross join (select seg from seg_counts where seg_len = 1) b where not exists (select 1 from conn c where c.prev = a.seg and c.seg = b.seg)"))
def invalid_pairs(spark, sf_dir):
    """The tokens that the keywords of the query set are never linked with."""
    words = C.query_tokens(workloads.clean(spark, sf_dir)).select(F.col("q").alias("seg"))
    return I.invalid_pairs(I.segment_counts(I.occurrences(G.of(spark, sf_dir, "geo").values(), 2)), _connections(spark, sf_dir, "geo"), words)


@query(O.sql(_GEO, "select distinct a.seg as s1, b.seg as s2 from occ a join vnear v on v.a = a.node_id join occ b on b.node_id = v.b where a.seg_len = 2"))
def connected_segments(spark, sf_dir):
    g = G.of(spark, sf_dir, "geo")
    occ = I.occurrences(g.values(), 2)
    counts = I.segment_counts(occ)
    return I.connected(counts.where("seg_len = 2"), counts, occ, G.reach(g, 3, strategy="resource", values_only=True))


add("connections_pairs_geo", lambda spark, sf_dir: _pair_counts(spark, sf_dir), O.sql(_GEO, "select a.seg as prev, a.seg_len as prev_len, b.seg, b.seg_len, sum(a.n * b.n)::bigint as cnt from vnear v join occ a on a.node_id = v.b join occ b on b.node_id = v.a where a.seg_len + b.seg_len <= 3 group by all"))


def _pair_counts(spark, sf_dir):
    g = G.of(spark, sf_dir, "geo")
    occ = I.occurrences(g.values(), 2)
    return I.connections(occ, None, 2, count="pairs", reach=G.reach(g, 3, strategy="resource", values_only=True))


@query(O.sql(_GEO, "select * from conn c where not contains(prev, '|') or exists (select 1 from conn s where s.prev = string_split(c.prev, '|')[1] and s.seg = string_split(c.prev, '|')[2])"))
def connections_clique_geo(spark, sf_dir):
    """Connection counts whose previous segments are linked with each other too."""
    g = G.of(spark, sf_dir, "geo")
    occ = materialise(I.occurrences(g.values(), 2))
    return I.connections(occ, materialise(I.linked(occ, G.reach(g, 3, strategy="resource", values_only=True), 2)), 2, shape="clique")


@query(O.sql([O.values_of("geo"), O.occurrences(), O.COUNTS, O.LEXICON], "select token, cnt, n_nodes, array_to_string(list_sort(list(term || ':1.0') filter (term is not null)), ',') as neighbours from vocab left join lex on related = token group by all"))
def token_index_geo(spark, sf_dir):
    found = I.token_index(I.token_rows(G.of(spark, sf_dir, "geo").values()), I.lexicon(spark))
    return found.withColumn("neighbours", F.array_join(F.transform("neighbours", lambda x: F.concat_ws(":", x["term"], x["sem_dist"])), ","))


@query(O.sql([O.values_of("retail"), O.occurrences(), O.COUNTS], "select token, cnt, n_nodes from vocab order by cnt desc, token limit 10"))
def hub_tokens(spark, sf_dir):
    return I.hub_tokens(I.vocabulary(I.token_rows(G.of(spark, sf_dir, "retail").values())), 10)


# --- candidates ---


def _candidates(spark, sf_dir, name, blocking):
    qt = C.query_tokens(workloads.variant(workloads.clean(spark, sf_dir), name))
    found = C.generate(qt, I.vocabulary(I.token_rows(G.of(spark, sf_dir, "geo").values())), I.lexicon(spark), P, blocking=blocking)
    return found.select("query_id", "pos", "q", "token", "dist", (F.round("log_p", 9) + 0.0).alias("log_p"), "rank")


_BASE = [O.values_of("geo"), O.occurrences(), O.COUNTS, O.clean()]
for _v in ("clean", "rand", "rule"):
    add(f"queries_{_v}", lambda spark, sf_dir, v=_v: workloads.variant(workloads.clean(spark, sf_dir), v).select("query_id", "text", "target"), O.sql([O.clean(), O.variant(_v)], "select query_id, text, target from queries"))
    for _b in ("none", "deletions", "grams", "lengths") if _v == "rand" else ("deletions",):
        add(f"candidates_{_v}_{_b}", lambda spark, sf_dir, v=_v, b=_b: _candidates(spark, sf_dir, v, b), O.sql([*_BASE, O.variant(_v), O.LEXICON, O.candidates(10)], "select query_id, pos, q, token, dist, round(log_p, 9) + 0.0 as log_p, rank from cands"))


@query(O.sql([*_BASE, O.variant("rule")], "select q, token, levenshtein(q, token) as edit_dist from (select distinct unnest(string_split(text, ' ')) as q from queries), vocab qualify row_number() over (partition by q order by levenshtein(q, token), token) <= 3"))
def lateral_top_m(spark, sf_dir):
    qt = C.query_tokens(workloads.rule(workloads.clean(spark, sf_dir)))
    return C.lateral(qt, I.vocabulary(I.token_rows(G.of(spark, sf_dir, "geo").values())), 3)


@query(O.sql([*_BASE, O.variant("clean"), O.LEXICON, O.candidates(10)], "select query_id, token, round(log_p + ln(cnt / (select sum(cnt) from vocab)), 9) as score from cands where pos = 1"))
def start_prob_geo(spark, sf_dir):
    _, ix = geo(spark, sf_dir, model="text")
    return R.start(R.candidates_of(workloads.clean(spark, sf_dir), ix, P), ix).select("query_id", F.col("pattern").alias("token"), F.round("score", 9).alias("score"))


# --- rewriters ---


def _rounded(df):
    return df.select("query_id", "rank", "rewrite", F.round("score", 6).alias("score"))


_RW = "select query_id, rank, rewrite, round(score, 6) as score from rw"


def _rewrites(mode="connected", p=P, variant="clean", executor="relational", function=None, graph="geo", count=50, rewards=None, whole=False):
    def run(spark, sf_dir):
        g = G.of(spark, sf_dir, graph)
        queries = workloads.variant(workloads.clean(spark, sf_dir, graph, count), variant)
        ix = I.build(g, p, model="text" if mode == "text" else "connected") if whole or mode == "text" else R.for_workload(g, [queries], p)
        return _rounded(function(queries, ix, p, mode=mode) if function else R.top_k(queries, ix, p, mode=mode, executor=executor, rewards=rewards))

    return run


def _scoped(spark, sf_dir):
    """As ``topk_conn_geo``, on an index that is built for this query set."""
    g = G.of(spark, sf_dir, "geo")
    cands = R.candidates_of(workloads.clean(spark, sf_dir), I.build(g, P, model="text"), P)
    return R.top_k(None, I.build(g, P, scope=materialise(R.scope(cands, P))), P, cands=cands)


add("topk_conn_geo", _rewrites(whole=True), O.sql(O.rewrites("connected"), _RW))
add("topk_conn_geo_scoped", lambda spark, sf_dir: _rounded(_scoped(spark, sf_dir)), O.sql(O.rewrites("connected"), _RW))
add("topk_text_geo", _rewrites("text"), O.sql(O.rewrites("text"), _RW))
add("topk_plain_geo", _rewrites("connected_plain"), O.sql(O.rewrites("connected_plain"), _RW))
add("topk_conn_geo_grouped", _rewrites(executor="grouped"), O.sql(O.rewrites("connected"), _RW))
add("topk_text_geo_grouped", _rewrites("text", executor="grouped"), O.sql(O.rewrites("text"), _RW))
add("exhaustive_conn_geo", _rewrites(function=R.exhaustive), O.sql(O.rewrites("connected"), _RW))
add("topk_conn_geo_rand", _rewrites(variant="rand"), O.sql(O.rewrites("connected", query_set="rand"), _RW))
add("topk_conn_geo_rule", _rewrites(variant="rule"), O.sql(O.rewrites("connected", query_set="rule"), _RW))
add("topk_conn_geo_eta0", _rewrites(p=P.but(eta=0.0)), O.sql(O.rewrites("connected", eta=0.0), _RW))
add("topk_conn_geo_beta1", _rewrites(p=P.but(beta=1.0)), O.sql(O.rewrites("connected", beta=1.0), _RW))
add("topk_conn_retail", _rewrites(graph="retail"), O.sql(O.rewrites("connected", "retail"), _RW))
add("topk_text_retail", _rewrites("text", graph="retail", variant="rand"), O.sql(O.rewrites("text", "retail", query_set="rand"), _RW))
add("topk_text_web", _rewrites("text", graph="web"), O.sql(O.rewrites("text", "web", queries=[O.clean_web(), O.variant("clean")]), _RW))
for _d in (2, 4):
    add(f"topk_conn_geo_d{_d}", _rewrites(p=P.but(d=_d)), O.sql(O.rewrites("connected", d=_d), _RW))
add("topk_conn_geo_n1", _rewrites(p=P.but(N=1)), O.sql(O.rewrites("connected", n=1), _RW))
add("topk_text_geo_n1", _rewrites("text", p=P.but(N=1)), O.sql(O.rewrites("text", n=1), _RW))
add("topk_conn_geo_compact", _rewrites(rewards=(W.LENGTH, W.compactness(0.5))), O.sql(O.rewrites("connected", gamma=0.5), _RW))
add("optimal_conn_geo", _rewrites(p=P.but(k=1)), O.sql(O.rewrites("connected", k=1), _RW))
for _n, _o in (("holistic_geo", {"order": "bottom_up"}), ("holistic_incremental_geo", {"order": "incremental"}), ("holistic_early_geo", {"order": "incremental", "early_return": True})):
    add(_n, lambda spark, sf_dir, o=_o: _rounded(holistic.top_k(workloads.clean(spark, sf_dir), geo(spark, sf_dir, model="text")[1], P, **o)), O.sql(O.holistic(), "select query_id, rank, rewrite, round(score, 6) as score from hw"))
add("raw_geo", lambda spark, sf_dir: R.identity(workloads.clean(spark, sf_dir)).select("query_id", "rewrite"), O.sql([O.clean()], "select query_id, replace(text, ' ', '/') as rewrite from clean_q"))

def _step(mode):
    """All extensions of the first keyword's candidates, with the probability of each."""

    def run(spark, sf_dir):
        ix = geo(spark, sf_dir, model="text")[1] if mode == "text" else geo_for(spark, sf_dir)[1]
        cands = R.candidates_of(workloads.clean(spark, sf_dir), ix, P)
        found = R.extend(R.start(cands, ix), cands, 2, ix, P, mode)
        return found.select("query_id", "rewrite", "pattern", "open_len", F.round("score", 6).alias("score"))

    return run


_STEP = "select query_id, rewrite, pattern, open_len::int as open_len, round(score, 6) as score from beam where pos = 2"
add("beam_step", _step("connected"), O.sql(O.rewrites("connected"), _STEP))
add("text_transitions_geo", _step("text"), O.sql(O.rewrites("text"), _STEP))


@query(O.sql([*_BASE, O.LEXICON], "select term, related, cnt from lex join vocab on related = token"))
def lexicon_join(spark, sf_dir):
    """Related words that occur in the data: the short list is broadcast."""
    vocab = I.vocabulary(I.token_rows(G.of(spark, sf_dir, "geo").values()))
    return vocab.join(F.broadcast(I.lexicon(spark)), F.col("related") == F.col("token")).select("term", "related", "cnt")  # a fixed short list


@query(O.sql(O.rewrites("text"), "select query_id, to_json({'rank': rank, 'rewrite': rewrite}) as line, array_to_string(list_transform(string_split(rewrite, '/'), lambda s: len(string_split(s, '+'))), ',') as lengths from rw"))
def rewrites_json(spark, sf_dir):
    """Rewrites as JSON lines, with a map from segment to its length beside them."""
    found = _found(workloads.clean(spark, sf_dir), geo(spark, sf_dir, model="text")[1], "text")
    parts = F.split("rewrite", "/")
    pairs = F.transform(parts, lambda s, i: F.struct(i.alias("key"), F.size(F.split(s, r"\+")).alias("value")))
    lengths = F.map_values(F.transform_values(F.map_from_entries(pairs), lambda k, v: v.cast("string")))
    return found.select("query_id", F.to_json(F.struct("rank", "rewrite")).alias("line"), F.array_join(lengths, ",").alias("lengths"))


@query("select event_id, unnest(json_keys(props)) as field from events where props is not null")
def props_fields(spark, sf_dir):
    """The fields of each event's JSON, read as a map."""
    e = table(spark, sf_dir, "events", ["event_id", "props"], F.col("props").isNotNull())
    return e.select("event_id", F.explode(F.map_keys(F.from_json("props", "map<string,string>"))).alias("field"))


def _toy(mode):
    def run(spark, sf_dir):
        ix, cands = I.build(examples.publications(spark)), examples.publication_candidates(spark)
        found = R.top_k(None, ix, P.but(norm="candidates"), mode=mode, cands=cands)
        return found.select("rank", "rewrite", F.round(F.exp("score"), 6).alias("score"))

    return run


for _m, _w in (("text", examples.TEXT), ("connected", examples.CONNECTED)):
    add(f"toy_{_m}", _toy(_m), "select * from (values " + ", ".join(f"({k}::int, '{r}', round({x}::double, 6))" for k, (r, x) in enumerate(_w, 1)) + ") t(rank, rewrite, score)")

# --- searches ---

_TARGETS = "targets as (select query_id, target as rewrite from clean_q)"
_SEARCH = [*_GEO[:5], O.clean(), _TARGETS, *O.answers("targets")]
_FOUND = "select query_id, array_to_string(elements, ',') as elements, length, round(tfidf, 6) as tfidf from found"


def _target_matches(spark, sf_dir, ix, limit=300):
    targets = workloads.clean(spark, sf_dir).select("query_id", F.lit(1).alias("rank"), F.col("target").alias("rewrite"), X.segments_of(F.col("target")).alias("segments"))
    return materialise(search.match(targets, ix.occurrences, limit=limit))


def _shown(df):
    return df.select("query_id", F.array_join("elements", ",").alias("elements"), "length", F.round("tfidf", 6).alias("tfidf"))


@query(O.sql(_SEARCH, _FOUND))
def answers_path_join(spark, sf_dir):
    g, ix = geo(spark, sf_dir, model="text")
    return _shown(search.path_join(_target_matches(spark, sf_dir, ix), G.reach(g, 3, strategy="resource", values_only=True)))


@query(O.sql(_SEARCH, _FOUND))
def answers_expand(spark, sf_dir):
    g, ix = geo(spark, sf_dir, model="text")
    return _shown(search.expand(_target_matches(spark, sf_dir, ix), g.edges, 3))


@query(O.sql(_SEARCH, "select query_id, array_to_string(elements, ',') as elements, row_number() over (partition by query_id order by round(tfidf / (1 + length), 9) desc, array_to_string(elements, ','))::int as rank from found"))
def ranked_answers(spark, sf_dir):
    g, ix = geo(spark, sf_dir, model="text")
    found = search.rank(search.path_join(_target_matches(spark, sf_dir, ix), G.reach(g, 3, strategy="resource", values_only=True)))
    return found.select("query_id", F.array_join("elements", ",").alias("elements"), "rank")


@query(O.sql([O.values_of("geo")], f"select node_id, label from vals where list_contains({O.tokens('label')}, 'nation')"))
def match_keyword(spark, sf_dir):
    return search.label_contains(G.of(spark, sf_dir, "geo").values(), "nation").select("node_id", "label")


@query(O.sql([O.values_of("retail"), O.occurrences()], "select node_id from occ where seg = 'anvil cold'"))
def match_segment(spark, sf_dir):
    return search.label_contains_all(G.of(spark, sf_dir, "retail").values(), ["cold", "anvil"], contiguous=True).select("node_id")


@query(O.sql([*_BASE], "select q.query_id, o.node_id from (select query_id, unnest(list_distinct(string_split(text, ' '))) as token, len(list_distinct(string_split(text, ' '))) as need from clean_q) q join occ o on o.seg = q.token group by q.query_id, o.node_id having count(*) = any_value(need)"))
def match_all_tokens(spark, sf_dir):
    words = C.query_tokens(workloads.clean(spark, sf_dir)).select("query_id", F.col("q").alias("token"))
    return search.match_all_tokens(I.token_rows(G.of(spark, sf_dir, "geo").values()), words)


@query(O.sql([*O.rewrites("connected"), "best as (select query_id, rewrite from rw where rank = 1)", *O.answers("best")], "select query_id, array_to_string(elements, ',') as elements, length, round(tfidf, 6) as tfidf from found"))
def pipeline_connected(spark, sf_dir):
    g, ix = geo_for(spark, sf_dir)
    best = R.optimal(workloads.clean(spark, sf_dir), ix, P)
    return _shown(search.path_join(materialise(search.match(best, ix.occurrences)), G.reach(g, 3, strategy="resource", values_only=True)))


_LISTED = "select query_id, rank, array_to_string(elements, ',') as elements, round(score, 6) as score from ranked_"
for _n in ("raw", "text", "holistic", "connected"):
    for _e in ("path_join", "expand"):
        add(f"pipeline_{_n}_{_e}", lambda spark, sf_dir, n=_n, e=_e: search.pipeline(workloads.clean(spark, sf_dir), (geo_for(spark, sf_dir) if n == "connected" else geo(spark, sf_dir, model="text"))[1], G.of(spark, sf_dir, "geo"), P, rewriter=n, engine=e).select("query_id", "rank", F.array_join("elements", ",").alias("elements"), F.round("score", 6).alias("score")), O.sql([*O.best_of(_n), *O.answers("best", most=5), O.RANKED], _LISTED))


@query(O.sql([*O.rewrites("connected"), *O.answers("rw", 2**31 - 1, 5, "query_id, rank")], "select query_id, rank, rewrite, round(score, 6) as score from rw semi join found using (query_id, rank)"))
def valid_rewrites(spark, sf_dir):
    """All connected rewrites that have an answer."""
    g, ix = geo_for(spark, sf_dir)
    found = R.top_k(workloads.clean(spark, sf_dir), ix, P)
    return _rounded(search.is_valid(materialise(found), ix.occurrences, G.reach(g, 3, strategy="resource", values_only=True)))


@query(O.sql([*O.rewrites("text"), O.relations_of("geo"), O.hops(3), f"segs_ as (select query_id, rank, rewrite, score, {O.canonical('rewrite')} as ss from rw)",
    "pair_ as (select *, unnest(list_transform(range(1, len(ss) + 1), lambda i: i)) as i from segs_)",
    "link_ as (select distinct a.seg as s1, b.seg as s2 from occ a join (select a, b from vnear union all select node_id, node_id from vals) v on v.a = a.node_id join occ b on b.node_id = v.b)",
    "bad_ as (select distinct x.query_id, x.rank from pair_ x join pair_ y on x.query_id = y.query_id and x.rank = y.rank and x.i < y.i where not exists (select 1 from link_ where s1 = x.ss[x.i] and s2 = y.ss[y.i]))"],
    "select query_id, rank, rewrite, round(score, 6) as score from rw where not exists (select 1 from bad_ where bad_.query_id = rw.query_id and bad_.rank = rw.rank)"))
def pairwise_valid_text(spark, sf_dir):
    g, ix = geo(spark, sf_dir, model="text")
    found = materialise(R.top_k(workloads.clean(spark, sf_dir), ix, P, mode="text"))
    return _rounded(I.pairwise_valid(found, ix.occurrences, G.reach(g, 3, strategy="resource", values_only=True)))


# --- measures ---

_RANKS = "ranks as (select q.query_id, min(r.rank) as rank from queries q left join {t} r on r.query_id = q.query_id and r.rewrite = q.target group by q.query_id)"
_MRR_SQL = "round(avg(coalesce(1.0::double / rank, 0)), 6)"
_SETS, _REWRITERS = ("clean", "rand", "rule"), ("connected", "text", "connected_plain", "holistic")


def _index(spark, sf_dir, graph, modes, queries, most=None, found=None) -> I.Index:
    """The index that these modes need for these sets of queries; ``found`` gets the candidates that were looked up for it."""
    g = G.of(spark, sf_dir, graph)
    return R.for_workload(g, queries, P, most, found) if any(m.startswith("connected") for m in modes) else I.build(g, P, model="text")


def _found(queries, ix, mode, p=P, cands=None):
    return materialise(holistic.top_k(queries, ix, p, cands=cands) if mode == "holistic" else R.top_k(queries, ix, p, mode=mode, cands=cands))


def _ranks_sql(mode, variant="clean", graph="geo", **params) -> list[str]:
    """CTEs that end in ranks(query_id, rank): where the target of each query stands."""
    if mode == "holistic":
        return [*O.holistic(graph, query_set=variant, **params), _RANKS.format(t="hw")]
    return [*O.rewrites(mode, graph, query_set=variant, **params), _RANKS.format(t="rw")]


def _per_run(measure, names, graphs=("geo",), modes=_REWRITERS, variants=_SETS):
    """A query with one part for each graph, rewriter and query set; ``measure(found, targets)`` gives the part."""

    def run(spark, sf_dir):
        rows = []
        for g in graphs:
            targets = materialise(workloads.clean(spark, sf_dir, g))
            sets = {v: materialise(workloads.variant(targets, v)) for v in variants}
            cands = []
            ix = _index(spark, sf_dir, g, modes, list(sets.values()), found=cands)
            cands = dict(zip(variants, cands or [R.candidates_of(q, ix, P) for q in sets.values()]))
            for m in modes:
                for v in variants:
                    at = {"graph": g, "model": m, "queries": v}
                    rows.append(measure(_found(sets[v], ix, m, cands=cands[v]), targets).select(*[F.lit(at[n]).alias(n) for n in names], "*"))
        return relational.union_all(rows)

    return run


def _per_run_sql(select, names, graphs=("geo",), modes=_REWRITERS, variants=_SETS) -> str:
    def one(graph):
        def part(i, model, variant, params):
            at = {"graph": graph, "model": model, "queries": variant}
            return select.format(label="".join(f"'{at[n]}' as {n}, " for n in names), ranks=f"ranks_{i}")

        return O.many(graph, [(m, v, {}) for m in modes for v in variants], _RANKS, part)

    return " union all ".join(f"select * from ({one(g)})" for g in graphs)


def _mrr(found, targets):
    return metrics.mrr(found, targets).select(F.round("mrr", 6).alias("mrr"))


def _hits(found, targets, ks=(1, 3, 5, 10)):
    return relational.union_all([metrics.hit_at_k(found, targets, k) for k in ks]).withColumn("hit", F.round("hit", 6))


_MRR_ROWS = "select {label}" + _MRR_SQL + " as mrr from {ranks}"
_HIT_ROWS = "select {label}k, round(avg(case when rank <= k then 1.0 else 0.0 end), 6) as hit from {ranks}, (values (1), (3), (5), (10)) v(k) group by k"
for _m in _REWRITERS:
    for _v in _SETS:
        _o = {"modes": (_m,), "variants": (_v,)}
        add(f"mrr_{_m}_{_v}", _per_run(_mrr, (), **_o), _per_run_sql(_MRR_ROWS, (), **_o))
_ALL = {"names": ("graph", "model", "queries"), "graphs": ("geo", "retail"), "modes": ("connected", "text", "holistic")}
add("compare_mrr", _per_run(_mrr, **_ALL), _per_run_sql(_MRR_ROWS, **_ALL))
add("compare_hit_at_k", _per_run(_hits, **_ALL), _per_run_sql(_HIT_ROWS, **_ALL))
_ONE = {"names": (), "modes": ("connected",), "variants": ("clean",)}
add("hit_at_k_connected", _per_run(_hits, **_ONE), _per_run_sql(_HIT_ROWS, **_ONE))
add("cumulative_hits", _per_run(lambda found, targets: metrics.cumulative_hits(metrics.target_ranks(found, targets)), **_ONE), _per_run_sql("select {label}rank, queries, sum(queries) over (order by rank)::bigint as within from (select rank, count(*) as queries from {ranks} where rank <= 10 group by rank)", **_ONE))


@query(O.sql([*_GEO[:5], O.clean(), _TARGETS, *O.answers("targets", 2**31 - 1)], "select k.*, a.* from (select count(*) as queries, min(len(string_split(text, ' ')))::bigint as keywords_min, max(len(string_split(text, ' ')))::bigint as keywords_max, avg(len(string_split(text, ' '))) as keywords_mean from clean_q) k, (select min(r) as answers_min, max(r) as answers_max, avg(r) as answers_mean from (select query_id, count(distinct elements) as r from found group by query_id)) a"))
def query_stats(spark, sf_dir):
    g, ix = geo(spark, sf_dir, model="text")
    queries = workloads.clean(spark, sf_dir)
    return metrics.query_stats(queries, workloads.judgments(queries, ix, G.reach(g, 3, strategy="resource", values_only=True)))


@query(" union all ".join(f"select '{t}' as relation, count(*) as tuples from {t}" for t in O.GRAPHS["retail"]))
def dataset_stats(spark, sf_dir):
    return metrics.dataset_stats(spark, sf_dir, O.GRAPHS["retail"])


@query(O.sql([*O.rewrites("connected"), "best as (select * from rw where rank = 1)"], "select (select sum(len(string_split(text, ' ')))::bigint from queries where query_id in (select query_id from best)) as keywords, sum(len(string_split(rewrite, '/')))::bigint as segments from best"))
def segment_reduction(spark, sf_dir):
    q = workloads.clean(spark, sf_dir)
    return metrics.segment_reduction(q, _found(q, geo_for(spark, sf_dir)[1], "connected"))


@query(O.sql([*O.rewrites("connected"), *O.answers("rw", 2**31 - 1, 5, "query_id, rank")], "select round(avg(case when f.query_id is null then 0.0 else 1.0 end), 6) as valid_share from rw left join (select distinct query_id, rank from found) f using (query_id, rank)"))
def valid_share(spark, sf_dir):
    """Share of the connected rewrites that have an answer."""
    g, ix = geo_for(spark, sf_dir)
    found = _found(workloads.clean(spark, sf_dir), ix, "connected")
    valid = search.is_valid(found, ix.occurrences, G.reach(g, 3, strategy="resource", values_only=True))
    return metrics.valid_share(found, valid).withColumn("valid_share", F.round("valid_share", 6))


@query(O.sql([*O.rewrites("connected"), *O.good(), *O.answers("rw", 2**31 - 1, 5, "query_id, rank")], "select round(avg(case when f.query_id is null then 0.0 else 1.0 end), 6) as relevant_share from rw left join (select distinct query_id, rank from (select query_id, rank, array_to_string(list_sort(list_distinct(elements)), ',') as nodes from found) semi join good using (query_id, nodes)) f using (query_id, rank)"))
def relevant_share(spark, sf_dir):
    """Share of the connected rewrites with at least one judged answer."""
    g, ix = geo_for(spark, sf_dir)
    queries = workloads.clean(spark, sf_dir)
    reach = materialise(G.reach(g, 3, strategy="resource", values_only=True))
    found = _found(queries, ix, "connected")
    answers = search.path_join(search.match(found, ix.occurrences, limit=2**31 - 1), reach)
    return metrics.relevant_share(answers, workloads.judgments(queries, ix, reach), found).withColumn("relevant_share", F.round("relevant_share", 6))


@query(O.sql([*O.best_of("connected"), O.answers("best", most=5)[0], O.answers("best", most=5)[1], *O.answers("best", most=5)[2:], O.RANKED, *O.good()], "select count(*) as both from (select distinct query_id, array_to_string(list_sort(list_distinct(elements)), ',') as nodes from ranked_ where rank <= 10) semi join good using (query_id, nodes)"))
def relevant_intersect(spark, sf_dir):
    """How many of the ten first answers of all queries are among the judged ones."""
    g, ix = geo_for(spark, sf_dir)
    reach = materialise(G.reach(g, 3, strategy="resource", values_only=True))
    queries = workloads.clean(spark, sf_dir)
    found = search.pipeline(queries, ix, g, P, reach=reach).where("rank <= 10")
    return metrics.overlap(found, workloads.judgments(queries, ix, reach)).agg(F.count(F.lit(1)).alias("both"))


_JUDGED = [*_GEO[:5], O.clean(), _TARGETS, *O.answers("targets", 2**31 - 1)]


@query(O.sql(_JUDGED, "select distinct query_id, array_to_string(elements, ',') as elements from found"))
def judgments_geo(spark, sf_dir):
    g, ix = geo(spark, sf_dir, model="text")
    return workloads.judgments(workloads.clean(spark, sf_dir), ix, G.reach(g, 3, strategy="resource", values_only=True)).select("query_id", F.array_join("elements", ",").alias("elements"))


_SHARED = ("connected", "text", "holistic", "raw")


def _quality(spark, sf_dir, what):
    queries = materialise(workloads.clean(spark, sf_dir))
    sets = {v: materialise(workloads.variant(queries, v)) for v in _SETS}
    g, ix = geo_for(spark, sf_dir, list(sets.values()))
    reach = materialise(G.reach(g, 3, strategy="resource", values_only=True))
    judged = materialise(workloads.judgments(queries, ix, reach))
    rows = []
    for v in _SETS:
        for n in _SHARED:
            found = materialise(search.pipeline(sets[v], ix, g, P, rewriter=n, reach=reach))
            for k in (1, 5, 10):
                one = metrics.mean_precision(found, judged, queries, k) if what == "precision" else metrics.mean_recall(found, judged, k)
                rows.append(one.select(F.lit(v).alias("queries"), F.lit(n).alias("rewriter"), "k", F.round(what, 6).alias(what)))
    return relational.union_all(rows)


def _quality_sql(what):
    value = "round((select sum(p) from prec where prec.k = ks.k) / (select count(*) from clean_q), 6)" if what == "precision" else "round((select avg(r) from rec where rec.k = ks.k), 6)"
    one = lambda v, n: O.sql([*O.best_of(n, v), *O.answers("best", most=5), O.RANKED, *O.good(), O.SHARES], f"select '{v}' as queries, '{n}' as rewriter, k, coalesce({value}, 0) as {what} from ks")
    return " union all ".join(f"select * from ({one(v, n)})" for v in _SETS for n in _SHARED)


add("precision_k", lambda spark, sf_dir: _quality(spark, sf_dir, "precision"), _quality_sql("precision"))
add("recall_k", lambda spark, sf_dir: _quality(spark, sf_dir, "recall"), _quality_sql("recall"))


def _sweep(param, values, graphs=("geo",), variants=_SETS):
    def run(spark, sf_dir):
        rows = []
        for g in graphs:
            targets = materialise(workloads.clean(spark, sf_dir, g))
            sets = {v: materialise(workloads.variant(targets, v)) for v in variants}
            ix = _index(spark, sf_dir, g, ("connected",), list(sets.values()), max(values) if param == "m" else None)
            for v in variants:
                rows += [_mrr(_found(sets[v], ix, "connected", P.but(**{param: x})), targets).select(F.lit(g).alias("graph"), F.lit(v).alias("queries"), F.lit(float(x)).alias(param), "mrr") for x in values]
        return relational.union_all(rows)

    return run


def _sweep_sql(param, values, graphs=("geo",), variants=_SETS):
    def one(graph):
        part = lambda i, model, variant, params: f"select '{graph}' as graph, '{variant}' as queries, {float(params[param])}::double as {param}, {_MRR_SQL} as mrr from ranks_{i}"
        return O.many(graph, [("connected", v, {param: x}) for v in variants for x in values], _RANKS, part)

    return " union all ".join(f"select * from ({one(g)})" for g in graphs)


for _p, _x in (("eta", (0, 1, 5, 10, 15)), ("beta", (0, 0.25, 0.33, 0.5, 1))):
    for _g in ("geo", "retail"):
        add(f"sweep_{_p}_{_g}", _sweep(_p, _x, (_g,)), _sweep_sql(_p, _x, (_g,)))
add("sweep_m", _sweep("m", (1, 2, 3, 5, 8, 10, 12, 15)), _sweep_sql("m", (1, 2, 3, 5, 8, 10, 12, 15)))


def _ablation_sql():
    runs = [(m, v, {}) for v in _SETS for m in ("holistic", "connected_plain", "connected")]
    rows = O.many("geo", runs, _RANKS, lambda i, model, variant, params: f"select '{variant}' as queries, '{model}' as model, {_MRR_SQL} as x from ranks_{i}")
    wide = "select queries, max(x) filter (model = 'holistic') as holistic, max(x) filter (model = 'connected_plain') as plain, max(x) filter (model = 'connected') as whole from (" + rows + ") group by queries"
    return f"select queries, holistic, plain, whole, round((plain - holistic) / holistic, 4) as gain_model, round((whole - plain) / plain, 4) as gain_rewards from ({wide})"


@query(_ablation_sql())
def ablation_rewards(spark, sf_dir):
    """MRR of the baseline, the model without and with rewards, and the gains from one to the next."""
    targets = materialise(workloads.clean(spark, sf_dir))
    sets = {v: materialise(workloads.variant(targets, v)) for v in _SETS}
    g, ix = geo_for(spark, sf_dir, list(sets.values()))
    rows = []
    for v in _SETS:
        q = sets[v]
        cands = R.candidates_of(q, ix, P)
        by = {"holistic": holistic.top_k(q, ix, P, cands=cands), "plain": R.top_k(q, ix, P, mode="connected_plain", cands=cands), "whole": R.top_k(q, ix, P, cands=cands)}
        one = None
        for n, f in by.items():
            m = metrics.mrr(materialise(f), targets).select(F.round("mrr", 6).alias(n))
            one = m if one is None else one.crossJoin(m)
        gain = lambda new, old: F.round(metrics.improvement(F.col(new), F.col(old)), 4)
        rows.append(one.select(F.lit(v).alias("queries"), "*", gain("plain", "holistic").alias("gain_model"), gain("whole", "plain").alias("gain_rewards")))
    return relational.union_all(rows)


_TABLE = {"names": ("model", "queries"), "modes": ("connected", "text"), "variants": ("clean", "rand")}
_mrr_table, _MRRS = _per_run(_mrr, **_TABLE), _per_run_sql(_MRR_ROWS, **_TABLE)
for _h, _g in (("rollup", "rollup (model, queries)"), ("cube", "cube (model, queries)"), ("sets", "grouping sets ((model), (queries))")):
    add(f"mrr_{_h}", lambda spark, sf_dir, h=_h: metrics.report(_mrr_table(spark, sf_dir), ["model", "queries"], "mrr", h).withColumn("mrr", F.round("mrr", 5)), f"select model, queries, round(avg(mrr), 5) as mrr from ({_MRRS}) group by {_g}")
add("mrr_pivot", lambda spark, sf_dir: metrics.pivot(_mrr_table(spark, sf_dir), "model", "queries", "mrr", ["clean", "rand"]), f"select model, max(mrr) filter (queries = 'clean') as clean, max(mrr) filter (queries = 'rand') as rand from ({_MRRS}) group by model")


def _mrr_web(spark, sf_dir, variant):
    queries = materialise(workloads.clean(spark, sf_dir, "web"))
    asked = materialise(workloads.variant(queries, variant))
    ix = _index(spark, sf_dir, "web", ("connected",), [asked])
    return relational.union_all([_mrr(_found(asked, ix, m), queries).select(F.lit(m).alias("model"), F.lit(variant).alias("queries"), "mrr") for m in ("text", "connected")])


for _v in ("clean", "rand"):
    _one = lambda m, v: O.sql(_ranks_sql(m, v, "web", queries=[O.clean_web(), O.variant(v)]), f"select '{m}' as model, '{v}' as queries, {_MRR_SQL} as mrr from ranks")
    add(f"mrr_web_{_v}", lambda spark, sf_dir, v=_v: _mrr_web(spark, sf_dir, v), " union all ".join(f"select * from ({_one(m, _v)})" for m in ("text", "connected")))


@query(O.sql(O.rewrites("connected"), "select query_id, min_by(rewrite, rank) as best, min_by(rewrite, rank) filter (rank = 2) as second, max_by(rewrite, rank) as last, count(*) as kept from rw group by query_id"))
def best_rewrite(spark, sf_dir):
    """The first, the second and the last rewrite of each query."""
    found = _found(workloads.clean(spark, sf_dir), geo_for(spark, sf_dir)[1], "connected")
    whole = (Window.unboundedPreceding, Window.unboundedFollowing)
    at = relational.windowed(found, ["query_id"], [F.col("rank")], whole, best=F.first("rewrite"), second=F.nth_value("rewrite", 2), last=F.last("rewrite"), kept=F.count(F.lit(1)))
    return at.where("rank = 1").select("query_id", "best", "second", "last", "kept")


@query(O.sql(O.rewrites("connected"), "select query_id, count(*) as kept from rw group by query_id having count(*) >= 5"))
def rich_queries(spark, sf_dir):
    """Queries with at least five rewrites."""
    found = _found(workloads.clean(spark, sf_dir), geo_for(spark, sf_dir)[1], "connected")
    return relational.having(found, ["query_id"], F.count(F.lit(1)).alias("kept"), F.col("kept") >= 5)


@query()
def states_per_step(spark, sf_dir):
    """Partial rewrites generated and kept by each rewriter; pruning shows in the last column."""
    _, ix = geo_for(spark, sf_dir)
    q = workloads.clean(spark, sf_dir)
    return relational.union_all([cost.states(q, ix, P, n).withColumn("rewriter", F.lit(n)) for n in ("connected", "text", "holistic")])


@query(O.sql([*O.rewrites("connected"), f"all_ as (select query_id, 'rewritten' as form, rewrite from rw where rank = 1 union all select query_id, 'raw', array_to_string({O.tokens('text')}, '/') from queries)",
    f"parts_ as (select query_id, form, unnest({O.canonical('rewrite')}) as seg from all_)", "size_ as (select seg, least(count(*), 300) as c from occ group by seg)"],
    "select query_id, (sum(c) filter (form = 'rewritten'))::bigint as rewritten, (sum(c) filter (form = 'raw'))::bigint as raw from parts_ join size_ using (seg) group by query_id"))
def match_sizes(spark, sf_dir):
    """Keyword elements of each query's best rewrite against those of the query as it is."""
    _, ix = geo_for(spark, sf_dir)
    q = workloads.clean(spark, sf_dir)
    a = cost.match_sizes(R.optimal(q, ix, P), ix).withColumnRenamed("elements", "rewritten")
    return a.join(cost.match_sizes(R.identity(q), ix).withColumnRenamed("elements", "raw"), "query_id", "full")


@query()
def unfinished_long(spark, sf_dir):
    """Each long query under a limit of states: what the holistic baseline would need, and the rewrites that both rewriters give."""
    q = materialise(workloads.long_queries(spark, sf_dir))
    _, ix = geo_for(spark, sf_dir, [q])
    return cost.unfinished(q, ix, P, 50_000)


@query(O.sql([*_GEO[:5]], "select n_a, l, n_c, n_max, n_a * l * (1 + pow(n_max * l, 2)) as bound_rows from (select count(*) as n_a, max(l)::bigint as l from (select node_id, sum(n) as l from occ where seg_len = 1 group by node_id)), (select sum(deg)::bigint as n_c, max(deg) as n_max from (select a, count(*) as deg from vnear group by a))"))
def index_bound(spark, sf_dir):
    g, ix = geo(spark, sf_dir, model="text")
    return cost.predict_index(g, ix.occurrences, G.reach(g, 3, strategy="resource", values_only=True), 2)


# --- experiments that measure time or size ---


@query()
def time_vs_k(spark, sf_dir):
    """Mean milliseconds a query of three rewriters over k, on a stored index."""
    return cost.rewriting_times(spark, sf_dir, "geo", P, ("connected", "text", "holistic"), (1, 5, 10), ("clean",))


@query()
def index_table(spark, sf_dir):
    """Bytes, rows and seconds of the token, text, connected and holistic indexes of each graph."""
    return cost.index_table(spark, sf_dir, ("geo", "retail"), P)


@query()
def search_times(spark, sf_dir):
    """Seconds of rewriting and of searching, for each query set, rewriter and engine."""
    return cost.search_times(spark, sf_dir, "geo", P, ("connected", "raw"), ("path_join", "expand"), _SETS)


@query()
def state_growth(spark, sf_dir):
    """Extensions generated against the analytic bound, over m and k."""
    _, ix = geo_for(spark, sf_dir)
    return cost.growth(workloads.clean(spark, sf_dir), ix, P, [2, 5, 10], [1, 10])


# --- relational operators ---

_LOG = "log as (select q.query_id, e.user_id as session_id, e.ts, e.event_id from events e join (select query_id, row_number() over (order by query_id) - 1 as slot, count(*) over () as n from clean_q) q on e.event_id % q.n = q.slot)"


@query(O.sql([O.clean(), _LOG, "builds as (select date_trunc('day', ts) as ts, max(event_id) as version from events where event_type = 'signup' group by 1)"], "select query_id, session_id, ts, coalesce((select max_by(version, b.ts) from builds b where b.ts <= log.ts), -1) as version from log"))
def asof_index_version(spark, sf_dir):
    """The index version that was valid when a query came; an index is built for each day with signups."""
    log = workloads.query_log(spark, sf_dir, workloads.clean(spark, sf_dir)).select("query_id", "session_id", "ts")
    builds = table(spark, sf_dir, "events").where("event_type = 'signup'").groupBy(F.date_trunc("day", "ts").alias("ts")).agg(F.max("event_id").alias("version"))
    return relational.asof_version(log, builds, "ts", "version").withColumn("version", F.coalesce("version", F.lit(-1)))


@query("select event_id, user_id, (select max_by(v.event_id, (v.ts, v.event_id)) from events v where v.event_type = 'view' and v.user_id = e.user_id and v.ts <= e.ts) as view_id from events e where event_type = 'click'")
def asof_last_view(spark, sf_dir):
    """The latest view of the same user at or before each click."""
    e = table(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type"])
    views = e.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("event_id").alias("view_id"))
    return relational.asof(e.where("event_type = 'click'").select("event_id", "user_id", "ts"), views, "ts", ["user_id"], "view_id").select("event_id", "user_id", "view_id")


@query("select a.event_id as view_id, b.event_id as click_id from events a join events b on a.user_id = b.user_id and a.event_type = 'view' and b.event_type = 'click' and epoch(b.ts) between epoch(a.ts) and epoch(a.ts) + 7200")
def interval_session_events(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("t", F.unix_micros(F.col("ts").cast("timestamp")) / 1e6)
    views = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("t").alias("lo"), (F.col("t") + 7200).alias("hi"))
    clicks = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), "t")
    return relational.interval_join(clicks, views, ["user_id"], "t", "lo", "hi", 7200.0).select("view_id", "click_id")


@query("select n_name, count(*) as orders, round(sum(o_totalprice), 2) as total from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey group by n_name")
def salted_nation_orders(spark, sf_dir):
    o = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]), F.col("o_custkey") == F.col("c_custkey")).withColumnRenamed("c_nationkey", "k")
    n = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("k"), "n_name")
    hot = o.groupBy("k").agg(F.count(F.lit(1)).alias("c")).orderBy(F.desc("c"), "k").limit(3)
    return relational.salted_join(o.select("k", "o_orderkey", "o_totalprice"), n, "k", 4, hot).groupBy("n_name").agg(F.count(F.lit(1)).alias("orders"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("select date_trunc('hour', ts) as hour, event_type, count(*) as events from events group by all")
def events_per_hour(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy(F.date_trunc("hour", "ts").alias("hour"), "event_type").agg(F.count(F.lit(1)).alias("events"))


@query("select event_id, count(*) over (partition by user_id order by epoch_us(ts) range between 3600000000 preceding and current row) as lately from events")
def event_rate_range(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)
    return table(spark, sf_dir, "events").select("event_id", F.count(F.lit(1)).over(w).alias("lately"))


@query("select user_id, round(exp(sum(ln(1 + value / 1000))), 6) as product from events where value >= 0 group by user_id")
def likelihood_product(spark, sf_dir):
    e = table(spark, sf_dir, "events", ["user_id", "value"], F.col("value") >= 0)
    return e.withColumn("x", 1 + F.col("value") / 1000).groupBy("user_id").agg(F.round(relational.product("x"), 6).alias("product"))


@query("select event_type, round(sum(ln(1 + value / 1000)), 4) as log_product from events where value >= 0 group by event_type")
def likelihood_log_product(spark, sf_dir):
    """The product over all events, as its logarithm: the product itself leaves the range of doubles."""
    e = table(spark, sf_dir, "events", ["event_type", "value"], F.col("value") >= 0)
    return e.groupBy("event_type").agg(F.round(relational.log_product(1 + F.col("value") / 1000), 4).alias("log_product"))


@query("select c_nationkey, c_custkey, rank from (select c_nationkey, c_custkey, row_number() over (partition by c_nationkey order by c_acctbal desc, c_custkey)::int as rank from (select * from customer union all select s_suppkey, s_name, s_nationkey, s_acctbal, null from supplier)) where rank <= 3")
def topk_union(spark, sf_dir):
    c = table(spark, sf_dir, "customer", ["c_nationkey", "c_custkey", "c_acctbal"])
    s = table(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("c_nationkey"), F.col("s_suppkey").alias("c_custkey"), F.col("s_acctbal").alias("c_acctbal"))
    return relational.top_k_union([c, s], ["c_nationkey"], [F.desc("c_acctbal"), F.col("c_custkey")], 3).select("c_nationkey", "c_custkey", "rank")


@query("select n_name, r_name, levenshtein(n_name, r_name) as dist from nation, region")
def edit_distance_pairs(spark, sf_dir):
    return table(spark, sf_dir, "nation", ["n_name"]).crossJoin(table(spark, sf_dir, "region", ["r_name"])).withColumn("dist", F.levenshtein("n_name", "r_name").cast("long"))
