"""Token index, segment counts, connection counts and the transition index that rewriting reads."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.functions.text import tokens, windows
from graphkw.params import RewriteParams
from graphkw.plans import graph as G
from graphkw.session import materialise

LEXICON = "term string, related string, sem_dist double"
#: a node linked with more one-token segments than these is a hub, whose pairs of segments are met block by block
HUB = 256
BLOCK = 2048
#: of a segment that one hub only is linked with: so many of its pairs may be counted elsewhere too
ELSEWHERE = 64


@dataclass(frozen=True)
class Index:
    """Everything a rewriter needs: vocabulary(token, cnt, n_nodes), segments(seg, seg_len, cnt), transitions(ctx, token,
    join_cnt, cut_cnt), totals(ctx, total), lexicon, and occurrences(node_id, seg, seg_len, n) for searches."""

    vocabulary: DataFrame
    segments: DataFrame
    occurrences: DataFrame
    transitions: DataFrame | None
    totals: DataFrame | None
    lexicon: DataFrame


def token_rows(nodes: DataFrame) -> DataFrame:
    """(node_id, pos, token) of all labelled nodes."""
    return nodes.where("label is not null").select("node_id", F.posexplode(tokens(F.col("label"))).alias("pos", "token"))


def vocabulary(rows: DataFrame) -> DataFrame:
    """(token, cnt, n_nodes): occurrences, and nodes that have it; counted in two steps so that hub tokens are summed early."""
    per_node = rows.groupBy("token", "node_id").agg(F.count(F.lit(1)).alias("c"))
    return per_node.groupBy("token").agg(F.sum("c").alias("cnt"), F.count(F.lit(1)).alias("n_nodes"))


def token_index(rows: DataFrame, lexicon: DataFrame) -> DataFrame:
    """The vocabulary with, for each token, its lexical neighbours and their distances."""
    near = lexicon.groupBy(F.col("related").alias("token")).agg(F.array_sort(F.collect_list(F.struct("term", "sem_dist"))).alias("neighbours"))
    return vocabulary(rows).join(near, "token", "left")


def hub_tokens(vocab: DataFrame, top: int) -> DataFrame:
    """The most frequent tokens."""
    return vocab.orderBy(F.desc("cnt"), "token").limit(top)


def occurrences(nodes: DataFrame, n: int, *, window: str = "tight") -> DataFrame:
    """(node_id, seg, seg_len, n): how often each segment of 1 to ``n + 1`` tokens stands in a label."""
    found = nodes.where("label is not null").select("node_id", F.explode(windows(tokens(F.col("label")), n + 1, window)).alias("seg"))
    return found.groupBy("node_id", "seg").agg(F.count(F.lit(1)).alias("n")).select("node_id", "seg", F.size(F.split("seg", " ")).alias("seg_len"), "n")


def segment_counts(occ: DataFrame) -> DataFrame:
    return occ.groupBy("seg", "seg_len").agg(F.sum("n").alias("cnt"))


def connected(left: DataFrame, right: DataFrame, occ: DataFrame, reach: DataFrame) -> DataFrame:
    """Pairs (s1, s2) of two tables of segments that different nodes within reach hold; segments that no node holds are cut before the join."""
    a = occ.select(F.col("node_id").alias("a"), F.col("seg").alias("s1")).join(left.select(F.col("seg").alias("s1")), "s1", "left_semi")
    b = occ.select(F.col("node_id").alias("b"), F.col("seg").alias("s2")).join(right.select(F.col("seg").alias("s2")), "s2", "left_semi")
    return a.join(reach.select("a", "b"), "a").join(b, "b").select("s1", "s2").distinct()


def linked(occ: DataFrame, reach: DataFrame, longest: int) -> DataFrame:
    """(node_id, p, p_len): segments that some other node within reach of a value node holds."""
    far = occ.where(F.col("seg_len") <= longest).select(F.col("node_id").alias("b"), F.col("seg").alias("p"), F.col("seg_len").alias("p_len"))
    return reach.select(F.col("a").alias("node_id"), "b").join(far, "b").select("node_id", "p", "p_len").distinct()


def linked_sets(near: DataFrame, n: int, pairs: DataFrame | None = None) -> list[DataFrame]:
    """(node_id, prev, prev_len) of the sets of 1 to ``n`` different segments that a node is linked with, one table for each size.

    With ``pairs(p, q)``, p < q, only sets whose segments are linked two by two; they grow from the segments with fewer partners.
    """
    step = near.select("node_id", F.col("p").alias("q"), F.col("p_len").alias("q_len"))
    now = near.select("node_id", F.array("p").alias("ps"), F.col("p").alias("last"), F.col("p_len").alias("prev_len"))
    out, both = [now], None
    if pairs is not None and n > 1:
        ends = pairs.select("p", "q").unionByName(pairs.select(F.col("q").alias("p"), F.col("p").alias("q")))
        many = ends.groupBy("p").agg(F.count(F.lit(1)).alias("many"))
        rank = ends.join(many, "p").join(many.select(F.col("p").alias("q"), F.col("many").alias("more")), "q").where("many < more or (many = more and p < q)").select("p", "q")
        here = near.select("node_id", "p").join(rank, "p").join(step.select("node_id", "q"), ["node_id", "q"])
        both = materialise(here.select("node_id", F.least("p", "q").alias("last"), F.greatest("p", "q").alias("q")))
    for size in range(2, n + 1):
        if both is None:
            wide = now.join(step, "node_id").where(F.col("q") > F.col("last"))
        else:
            wide = now.join(both, ["node_id", "last"]).join(step, ["node_id", "q"])
            for k in range(size - 2):  # the new segment goes with the earlier ones too
                wide = wide.withColumn("_p", F.col("ps")[k]).join(both.select("node_id", F.col("last").alias("_p"), "q"), ["node_id", "_p", "q"], "left_semi").drop("_p")
        wide = wide.where(F.col("prev_len") + F.col("q_len") <= n)
        now = wide.select("node_id", F.concat("ps", F.array("q")).alias("ps"), F.col("q").alias("last"), (F.col("prev_len") + F.col("q_len")).alias("prev_len"))
        out.append(now)
    return [x.select("node_id", F.array_join("ps", "|").alias("prev"), "prev_len") for x in out]


@dataclass(frozen=True)
class HubPairs:
    """Pairs of one-token segments that one node only, a hub, is linked with: their counts are this node's and need no sum.

    ``hubs`` (node_id). ``left`` (node_id, i, j, p, elsewhere): segments of a single hub, with their partners that are counted elsewhere.
    ``right`` (node_id, i, j, qs): a block of the hub's segments; ``again`` marks a second copy of those of several hubs, as these
    don't come as ``p`` themselves. ``blocks``: the number of pairs of blocks.
    """

    hubs: DataFrame
    left: DataFrame
    right: DataFrame
    blocks: int

    def rows(self, held: DataFrame) -> DataFrame:
        """(p, q: struct<s, alone, again>) of each pair with each row of ``held(node_id, ...)`` of its hub. Nothing is shuffled by pair."""
        left = self.left.join(held.join(self.hubs, "node_id", "left_semi"), "node_id").repartition(min(self.blocks, 4096), "node_id", "i", "j")
        wide = left.join(self.right.hint("merge"), ["node_id", "i", "j"]).select("p", "elsewhere", *held.drop("node_id").columns, F.explode("qs").alias("q"))
        return wide.where((F.col("q.s") != F.col("p")) & ~F.array_contains("elsewhere", F.col("q.s"))).drop("elsewhere")


def hub_pairs(near: DataFrame, occ: DataFrame) -> tuple[DataFrame, HubPairs | None]:
    """All pairs of linked one-token segments in two parts: (node_id, prev, prev_len) of those whose counts may come from several
    nodes, as in ``linked_sets``, and those of one hub only, which are most of the square of what hubs link.

    A pair is of one hub only if one of its segments is linked with no other hub, and neither a smaller node nor a context of
    ``_joins`` has the pair; pairs that these have are listed, and met at the hub too.
    """
    one = near.where("p_len = 1").select("node_id", "p")
    hubs = materialise(one.groupBy("node_id").agg(F.count(F.lit(1)).alias("many")).where(F.col("many") > HUB))
    listed = lambda df: df.select("node_id", F.concat_ws("|", "p", "q").alias("prev"), F.lit(2).alias("prev_len"))
    with_later = lambda df: df.join(df.withColumnRenamed("p", "q"), "node_id").where("p < q")
    if hubs.isEmpty():
        return listed(with_later(one)), None
    at = materialise(one.join(hubs, "node_id"))
    small = materialise(with_later(one.join(hubs.select("node_id"), "node_id", "left_anti")))
    opened = occ.where("seg_len = 2").select("node_id", F.explode(F.split("seg", " ")).alias("q"))
    ends = small.select("p", "q").unionByName(one.join(opened, "node_id").where("p <> q").select(F.least("p", "q").alias("p"), F.greatest("p", "q").alias("q"))).distinct()
    ends = ends.unionByName(ends.select(F.col("q").alias("p"), F.col("p").alias("q")))
    alone = at.groupBy("p").agg(F.min("node_id").alias("node_id"), F.count(F.lit(1)).alias("held")).where("held = 1").select("node_id", "p")
    met = materialise(ends.join(alone, "p").join(at.select("node_id", F.col("p").alias("q")), ["node_id", "q"]).select("node_id", "p", "q"))
    crowded = met.groupBy("p").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > ELSEWHERE)
    met = met.join(crowded, "p", "left_anti")
    lists = met.groupBy("p").agg(F.collect_list("q").alias("elsewhere"))
    free = materialise(alone.join(crowded, "p", "left_anti").join(lists, "p", "left").select("p", F.coalesce("elsewhere", F.array().cast("array<string>")).alias("elsewhere")))
    shared = at.select("node_id", "p").join(free, "p", "left_anti")
    double = met.select("node_id", F.least("p", "q").alias("p"), F.greatest("p", "q").alias("q")).distinct()
    several = small.unionByName(with_later(shared)).unionByName(double)
    count = F.ceil(F.col("many") / BLOCK)
    rows = at.select("node_id", "p", count.alias("n"), F.pmod(F.xxhash64("p"), count).alias("i")).join(free, "p", "left")
    rows = materialise(rows.withColumn("alone", F.col("elsewhere").isNotNull()))
    times = F.when(F.col("alone"), F.array(F.lit(False))).otherwise(F.array(F.lit(False), F.lit(True)))
    blocks = rows.withColumn("again", F.explode(times)).groupBy("node_id", "n", F.col("i").alias("j")).agg(F.collect_list(F.struct(F.col("p").alias("s"), "alone", "again")).alias("qs"))
    every = F.sequence(F.lit(0).cast("long"), F.col("n") - 1)
    left = rows.where("alone").select("node_id", "i", F.explode(every).alias("j"), "p", "elsewhere")
    right = blocks.select("node_id", F.explode(every).alias("i"), "j", "qs")
    number = hubs.agg(F.sum(count * count)).first()[0]
    return listed(several), HubPairs(hubs.select("node_id"), left, right, int(number))


def _counted(sets: DataFrame, occ: DataFrame, n: int) -> DataFrame:
    both = sets.join(occ, "node_id").where(F.col("prev_len") + F.col("seg_len") <= n + 1)
    return both.groupBy("prev", "prev_len", "seg", "seg_len").agg(F.sum("n").alias("cnt"))


def connections(occ: DataFrame, near: DataFrame, n: int, *, shape: str = "star", count: str = "occurrence", reach: DataFrame | None = None, scope: DataFrame | None = None) -> DataFrame:
    """(prev, prev_len, seg, seg_len, cnt): counts of ``seg`` where every segment of ``prev`` is linked.

    ``prev`` holds one or more different segments joined by ``|``; all lengths together are at most ``n + 1``. ``near`` is
    ``linked`` (or its witness form). ``count='pairs'`` counts pairs of occurrences for single segments; ``shape='clique'``
    also asks the segments of ``prev`` to be linked with each other. Sets of two and more segments grow with the square of what a
    hub is linked with; ``scope`` (prev) names the segments and sets to count, and then only the nodes linked with all of one's are met.
    """
    if count == "pairs":
        a = occ.select(F.col("node_id").alias("b"), F.col("seg").alias("prev"), F.col("seg_len").alias("prev_len"), F.col("n").alias("m"))
        pairs = reach.select("a", "b").join(a, "b").join(occ.withColumnRenamed("node_id", "a"), "a").where(F.col("prev_len") + F.col("seg_len") <= n + 1)
        return pairs.groupBy("prev", "prev_len", "seg", "seg_len").agg(F.sum(F.col("n") * F.col("m")).alias("cnt"))
    if shape == "clique" and scope is None:
        single = materialise(_counted(linked_sets(near, 1)[0], occ, n))
        ends = single.select(F.least("prev", "seg").alias("p"), F.greatest("prev", "seg").alias("q")).where("p <> q").distinct()
        return reduce(DataFrame.unionByName, [single, *[_counted(x, occ, n) for x in linked_sets(near, n, materialise(ends))[1:]]])
    parts = []
    if scope is not None:
        named = scope.select("prev", F.split("prev", r"\|").alias("ps")).where(F.size("ps") > 1).distinct()
        holders = near.join(named.select(F.explode("ps").alias("p")).distinct(), "p", "left_semi").groupBy("p").agg(F.count(F.lit(1)).alias("held"))
        ranked = named.select("prev", F.explode("ps").alias("p")).join(holders, "p").groupBy("prev").agg(F.array_sort(F.collect_list(F.struct("held", "p"))).alias("r"))
        # the segment that the fewest nodes are linked with comes first; a set with one that none is linked with has no counts
        named = ranked.select("prev", F.transform("r", lambda x: x["p"]).alias("ps")).where(F.size("ps") == F.size(F.split("prev", r"\|")))
        held = named.join(near, F.col("ps")[0] == F.col("p")).select("prev", "ps", "node_id", F.col("p_len").alias("prev_len"))
        for size in range(2, n + 1):
            step_ = near.select("node_id", F.col("p").alias("q"), F.col("p_len").alias("q_len"))
            held = held.withColumn("q", F.get("ps", F.lit(size - 1))).join(step_, ["node_id", "q"]).select("prev", "ps", "node_id", (F.col("prev_len") + F.col("q_len")).alias("prev_len"))
            whole = held.where(F.size("ps") == size).select("node_id", "prev", "prev_len").join(occ, "node_id").where(F.col("prev_len") + F.col("seg_len") <= n + 1)
            parts.append(whole.groupBy("prev", "prev_len", "seg", "seg_len").agg(F.sum("n").alias("cnt")))
    single = near if scope is None or shape == "clique" else near.join(scope.select(F.col("prev").alias("p")).distinct(), "p", "left_semi")
    sets = linked_sets(single, n if scope is None else 1)
    if scope is None and n == 2:
        sets[1], hubs = hub_pairs(near, occ)
        if hubs:
            pairs = hubs.rows(_tokens(occ)).where((F.col("q.alone") & (F.col("p") < F.col("q.s"))) | F.col("q.again"))
            prev = F.concat(F.least("p", "q.s"), F.lit("|"), F.greatest("p", "q.s"))
            parts.append(pairs.select(prev.alias("prev"), F.lit(2).alias("prev_len"), F.col("token").alias("seg"), F.lit(1).alias("seg_len"), F.col("n").alias("cnt")))
    parts += [_counted(x, occ, n) for x in sets]
    found = reduce(DataFrame.unionByName, parts)
    if shape == "clique":
        single = found.where(~F.col("prev").contains("|")).select(F.concat_ws("|", F.array_sort(F.array("prev", "seg"))).alias("pair")).distinct()
        ps = F.split("prev", r"\|")
        pairs = F.flatten(F.transform(ps, lambda x, i: F.transform(F.slice(ps, i + 2, F.size(ps)), lambda y: F.concat_ws("|", F.array_sort(F.array(x, y))))))
        wide = found.where(F.col("prev").contains("|"))
        bad = wide.select("prev").distinct().select("prev", F.explode(pairs).alias("pair")).join(single, "pair", "left_anti").select("prev")
        found = found.where(~F.col("prev").contains("|")).unionByName(wide.join(bad, "prev", "left_anti"))
    return found


def context(prev, opened):
    """The key of a context: closed segments, then the open one."""
    return F.concat_ws(">", prev, opened)


def _joins(segments: DataFrame, conns: DataFrame, n: int) -> DataFrame:
    """(ctx, token, join_cnt) of segments and connected segments of two and more tokens."""
    longer = segments.where("seg_len >= 2").select(F.lit("").alias("prev"), F.lit(0).alias("prev_len"), "seg", "seg_len", "cnt").unionByName(conns.where("seg_len >= 2"))
    words = F.split("seg", " ")
    places = longer.where(F.col("prev_len") + F.col("seg_len") - 1 <= n).select("prev", "seg", "cnt", F.explode(F.array_distinct(words)).alias("token"))
    at = F.array_position(F.split("seg", " "), F.col("token")).cast("int")
    ws = F.split("seg", " ")
    rest = F.array_join(F.concat(F.slice(ws, F.lit(1), at - 1), F.slice(ws, at + 1, F.size(ws))), " ")
    return places.select(context(F.col("prev"), rest).alias("ctx"), "token", F.col("cnt").alias("join_cnt"))


def _cut_contexts(df: DataFrame, n: int) -> DataFrame:
    """Adds ``ctx``: every context that a set of segments (prev, prev_len) makes, with each of them as the open one.

    A closed segment may equal the open one; as sets of segments both contexts count the same.
    """
    ps = F.split("prev", r"\|")
    opened = df.where(F.col("prev_len") <= n).withColumn("_open", F.explode(ps))
    main = context(F.array_join(F.filter(ps, lambda x: x != F.col("_open")), "|"), F.col("_open"))
    again = F.when(F.col("prev_len") + F.size(F.split("_open", " ")) <= n, context(F.col("prev"), F.col("_open")))
    return opened.withColumn("ctx", F.explode(F.array_compact(F.array(main, again)))).drop("_open")


def transitions(segments: DataFrame, conns: DataFrame, n: int) -> DataFrame:
    """(ctx, token, join_cnt, cut_cnt): for each context and next token the counts of joining and of cutting."""
    ends = conns.where((F.col("seg_len") == 1) & (F.col("prev_len") <= n)).select("prev", "prev_len", F.col("seg").alias("token"), F.col("cnt").alias("cut_cnt"))
    return merge_counts(_joins(segments, conns, n), _cut_contexts(ends, n).select("ctx", "token", "cut_cnt"))


def _tokens(occ: DataFrame) -> DataFrame:
    return occ.where("seg_len = 1").select("node_id", F.col("seg").alias("token"), "n")


def _hub_context() -> Column:
    """The context of a pair of ``HubPairs``: each of its segments is the open one once."""
    p, q, opens = F.col("p"), F.col("q.s"), F.lit(">")
    return F.when(F.col("q.again"), F.concat(p, opens, q)).otherwise(F.concat(q, opens, p))


def direct_transitions(segments: DataFrame, occ: DataFrame, near: DataFrame, n: int, pairs: tuple[DataFrame, HubPairs | None] | None = None) -> DataFrame:
    """As ``transitions`` of all connection counts, which it doesn't write: what a node is linked with goes to its contexts at once.

    ``pairs``: the ``hub_pairs`` of ``near``, if they are there already.
    """
    sets, zero, hubs = linked_sets(near, n), F.lit(0).cast("long"), None
    joins = _joins(segments, reduce(DataFrame.unionByName, [_counted(x, occ.where("seg_len >= 2"), n) for x in sets[: max(n - 1, 1)]]), n)
    if n == 2:
        sets[1], hubs = pairs or hub_pairs(near, occ)
    ends = reduce(DataFrame.unionByName, sets).join(_tokens(occ), "node_id")
    both = _cut_contexts(ends, n).select("ctx", "token", zero.alias("j"), F.col("n").alias("c")).unionByName(joins.select("ctx", "token", F.col("join_cnt").alias("j"), zero.alias("c")))
    found = both.groupBy("ctx", "token").agg(F.sum("j").alias("join_cnt"), F.sum("c").alias("cut_cnt"))
    if hubs is None:
        return found
    rows = hubs.rows(_tokens(occ)).select(_hub_context().alias("ctx"), "token", zero.alias("join_cnt"), F.col("n").alias("cut_cnt"))
    return found.unionByName(rows)


def direct_totals(segments: DataFrame, occ: DataFrame, near: DataFrame, n: int, pairs: tuple[DataFrame, HubPairs | None] | None = None) -> DataFrame:
    """As ``context_totals`` of all transitions, which it doesn't form: a node gives each of its contexts the number of its tokens."""
    sets, hubs = linked_sets(near, n), None
    joins = _joins(segments, reduce(DataFrame.unionByName, [_counted(x, occ.where("seg_len >= 2"), n) for x in sets[: max(n - 1, 1)]]), n)
    if n == 2:
        sets[1], hubs = pairs or hub_pairs(near, occ)
    held = occ.where("seg_len = 1").groupBy("node_id").agg(F.sum("n").alias("n"))
    ends = _cut_contexts(reduce(DataFrame.unionByName, sets).join(held, "node_id"), n).select("ctx", "n")
    found = ends.unionByName(joins.select("ctx", F.col("join_cnt").alias("n"))).groupBy("ctx").agg(F.sum("n").alias("total"))
    if hubs is None:
        return found
    return found.unionByName(hubs.rows(held).select(_hub_context().alias("ctx"), F.col("n").alias("total")))


def merge_counts(joins: DataFrame, cuts: DataFrame) -> DataFrame:
    merged = joins.join(cuts, ["ctx", "token"], "full")
    return merged.select("ctx", "token", F.coalesce("join_cnt", F.lit(0)).alias("join_cnt"), F.coalesce("cut_cnt", F.lit(0)).alias("cut_cnt"))


def context_totals(trans: DataFrame) -> DataFrame:
    return trans.groupBy("ctx").agg(F.sum(F.col("join_cnt") + F.col("cut_cnt")).alias("total"))


def lexicon(spark: SparkSession) -> DataFrame:
    """The built-in list of related words over the tables' vocabulary."""
    rows = [("small", "little"), ("large", "big"), ("purchase", "buy"), ("error", "failure"), ("signup", "register"), ("automobile", "car"), ("furniture", "furnishing"), ("household", "home"), ("new", "recent"), ("ring", "circle")]
    both = [(a, b, 1.0) for a, b in rows] + [(b, a, 1.0) for a, b in rows]
    return spark.createDataFrame(both, LEXICON)


def build(graph: G.Graph, p: RewriteParams = RewriteParams(), *, lex: DataFrame | None = None, model: str = "connected", strategy: str = "resource", store: bool = True, window: str = "tight", count: str = "occurrence", shape: str = "star", label_resources: bool = False, scope: DataFrame | None = None) -> Index:
    """The index of a graph; with ``label_resources`` also labelled resources are ends of paths. ``model='text'`` leaves out what needs paths; ``strategy`` chooses how paths are closed.

    ``scope`` (``rewrite.scope`` of a workload's candidates) limits counts to the linked segments the workload can ask for; its
    rewrites stay the same.
    """
    spark = graph.nodes.sparkSession
    keep = materialise if store else (lambda df: df)
    labelled = graph.nodes.where("label is not null")
    occ = keep(occurrences(labelled, p.N, window=window))
    found = Index(keep(vocabulary(token_rows(labelled))), keep(segment_counts(occ)), occ, None, None, lex if lex is not None else lexicon(spark))
    if model != "connected":
        return found
    return connect(found, graph, p, strategy=strategy, store=store, count=count, shape=shape, label_resources=label_resources, scope=scope)


def connect(index: Index, graph: G.Graph, p: RewriteParams = RewriteParams(), *, strategy: str = "resource", store: bool = True, count: str = "occurrence", shape: str = "star", label_resources: bool = False, scope: DataFrame | None = None) -> Index:
    """Adds what needs paths to a text index; arguments as in ``build``."""
    keep = materialise if store else (lambda df: df)
    occ, pairs = index.occurrences, None
    if strategy == "witness":
        near = G.linked_by_witness(occ.where(F.col("seg_len") <= p.N), graph.edges, p.d).select("node_id", F.col("seg").alias("p"), F.size(F.split("seg", " ")).alias("p_len"))
    else:
        pairs = G.reach(graph, p.d, strategy=strategy, values_only=not label_resources)
        near = linked(occ, pairs, p.N)
    near = keep(near)
    if (shape, count, scope) == ("star", "occurrence", None):
        pairs = hub_pairs(near, occ) if p.N == 2 else None
        trans = keep(direct_transitions(index.segments, occ, near, p.N, pairs))
        if pairs:  # the totals of hubs are known without the sum of all transitions
            return replace(index, transitions=trans, totals=keep(direct_totals(index.segments, occ, near, p.N, pairs)))
    else:
        trans = keep(transitions(index.segments, keep(connections(occ, near, p.N, shape=shape, count=count, reach=pairs, scope=scope)), p.N))
    return replace(index, transitions=trans, totals=keep(context_totals(trans)))


def unlinked(segments: DataFrame, conns: DataFrame) -> DataFrame:
    """(prev, tokens): for each token, how many tokens (itself too) occur but are never linked with it. The pairs aren't listed."""
    one = segments.where("seg_len = 1").select("seg")
    every = one.agg(F.count(F.lit(1)).alias("every"))
    single = conns.where((~F.col("prev").contains("|")) & (F.col("prev_len") == 1) & (F.col("seg_len") == 1))
    partners = single.groupBy("prev").agg(F.count_distinct("seg").alias("got"))
    found = one.select(F.col("seg").alias("prev")).join(partners, "prev", "left").crossJoin(F.broadcast(every))  # one row
    return found.select("prev", (F.col("every") - F.coalesce("got", F.lit(0))).alias("tokens"))


def invalid_pairs(segments: DataFrame, conns: DataFrame, tokens: DataFrame) -> DataFrame:
    """Pairs (prev, seg) of a token of ``tokens(seg)``, a short list such as a query's candidates, and any token never linked with it."""
    one = segments.where("seg_len = 1").select("seg")
    pairs = one.join(tokens.select("seg").distinct(), "seg", "left_semi").select(F.col("seg").alias("prev")).crossJoin(one)
    return pairs.join(conns.where(~F.col("prev").contains("|")).select("prev", "seg"), ["prev", "seg"], "left_anti")


def pairwise_valid(rewrites: DataFrame, occ: DataFrame, reach: DataFrame) -> DataFrame:
    """Rewrites whose segments all occur and are all linked two by two; the same node may hold two segments."""
    segs = rewrites.select("query_id", "rank", F.posexplode("segments").alias("i", "s"))
    held = occ.join(segs.select(F.col("s").alias("seg")).distinct(), "seg", "left_semi").select("node_id", "seg")
    pairs = segs.alias("x").join(segs.alias("y"), ["query_id", "rank"]).where("x.i < y.i").select("query_id", "rank", F.col("x.s").alias("s1"), F.col("y.s").alias("s2"))
    near = reach.select("a", "b").unionByName(held.select(F.col("node_id").alias("a"), F.col("node_id").alias("b")).distinct())
    links = held.select(F.col("node_id").alias("a"), F.col("seg").alias("s1")).join(near, "a").join(held.select(F.col("node_id").alias("b"), F.col("seg").alias("s2")), "b").select("s1", "s2").distinct()
    bad = pairs.join(links, ["s1", "s2"], "left_anti").select("query_id", "rank")
    absent = segs.join(held.select(F.col("seg").alias("s")).distinct(), "s", "left_anti").select("query_id", "rank")
    return rewrites.join(bad.union(absent).distinct(), ["query_id", "rank"], "left_anti")


def save(index: Index, path: str) -> None:
    """Parquet, segments partitioned by length, transitions sorted by context so that files can be skipped."""
    index.vocabulary.write.mode("overwrite").parquet(f"{path}/vocabulary")
    index.segments.write.mode("overwrite").partitionBy("seg_len").parquet(f"{path}/segments")
    index.occurrences.repartition("seg").sortWithinPartitions("seg").write.mode("overwrite").parquet(f"{path}/occurrences")
    index.lexicon.write.mode("overwrite").parquet(f"{path}/lexicon")
    if index.transitions is not None:
        index.transitions.repartition("ctx").sortWithinPartitions("ctx", "token").write.mode("overwrite").parquet(f"{path}/transitions")
        index.totals.write.mode("overwrite").parquet(f"{path}/totals")


def load(spark: SparkSession, path: str, *, text_only: bool = False) -> Index:
    read = lambda name: spark.read.parquet(f"{path}/{name}")
    trans = None if text_only else read("transitions")
    return Index(read("vocabulary"), read("segments").select("seg", "seg_len", "cnt"), read("occurrences"), trans, None if text_only else read("totals"), read("lexicon"))


def save_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A catalog table bucketed and sorted by its key, so that lookups and joins on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


