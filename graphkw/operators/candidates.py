"""Query tokens and their candidate tokens: at most m for each keyword, nearest first."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.functions.text import tokens
from graphkw.params import RewriteParams

#: the largest vocabulary that the unblocked comparison broadcasts
BROADCAST_TOKENS = 200_000
#: so many different keywords of a batch may be broadcast, with what is left of them after deletions, to the tasks that read the vocabulary
BROADCAST_WORDS = 2_000


def query_tokens(queries: DataFrame) -> DataFrame:
    """(query_id, pos, q, n): keywords in order, positions from 1, with the query's length."""
    words = queries.select("query_id", tokens(F.col("text")).alias("ws"))
    return words.select("query_id", F.posexplode("ws").alias("p0", "q"), F.size("ws").alias("n")).select("query_id", (F.col("p0") + 1).alias("pos"), "q", "n")


def distance(edit: Column, semantic: Column, p: RewriteParams) -> Column:
    """One distance from an edit and a semantic distance; a missing one doesn't count."""
    if p.combine == "min":
        return F.least(edit, semantic)
    if p.combine == "sum":
        return F.coalesce(edit, F.lit(0.0)) + F.coalesce(semantic, F.lit(0.0))
    w = p.semantic_weight
    return F.when(semantic.isNull(), edit).when(edit.isNull(), semantic).otherwise((1 - w) * edit + w * semantic)


def deletions(word: Column, most: int) -> Column:
    """The word and what is left of it after up to ``most`` deleted characters."""
    out = F.array(word)
    for _ in range(most):
        shorter = F.flatten(F.transform(out, lambda w: F.transform(F.sequence(F.lit(1), F.greatest(F.char_length(w), F.lit(1))), lambda i: F.concat(F.substring(w, F.lit(1), i - 1), F.substring(w, i + 1, F.char_length(w))))))
        out = F.array_distinct(F.concat(out, shorter))
    return out


def grams(word: Column, q: int = 2) -> Column:
    padded = F.concat(F.lit("^"), word, F.lit("$"))
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.char_length(padded) - q + 1), lambda i: F.substring(padded, i, F.lit(q))))


def edit_pairs(words: DataFrame, vocab: DataFrame, p: RewriteParams, blocking: str) -> DataFrame:
    """(q, token, edit_dist) of all pairs within ``max_edit``; every blocking finds the same pairs.

    ``none`` compares all pairs, to check the others by: it broadcasts the vocabulary and refuses a large one; ``deletions`` joins on common remains after
    deletions, of which the vocabulary has many for each token, so that side is never broadcast, however small its files are; ``grams`` on common character pairs; ``lengths`` on lengths that differ by at most ``max_edit``.
    """
    e = p.max_edit
    v = vocab.select("token")
    if blocking == "none":
        if v.limit(BROADCAST_TOKENS + 1).count() > BROADCAST_TOKENS:
            raise ValueError(f"more than {BROADCAST_TOKENS} tokens: compare them by a blocking")
        pairs = words.crossJoin(F.broadcast(v))
    elif blocking == "deletions":
        left = words.select("q", F.explode(deletions(F.col("q"), e)).alias("rest"))
        right = v.select("token", F.explode(deletions(F.col("token"), e)).alias("rest"))
        few = words.limit(BROADCAST_WORDS + 1).count() <= BROADCAST_WORDS
        pairs = (F.broadcast(left).join(right, "rest") if few else left.join(right.hint("merge"), "rest")).select("q", "token").distinct()
    elif blocking == "lengths":
        left = words.select("q", F.explode(F.sequence(F.char_length("q") - e, F.char_length("q") + e)).alias("len"))
        pairs = left.join(v.withColumn("len", F.char_length("token")), "len").select("q", "token")
    elif blocking == "grams":
        # words so short that e edits can leave no common pair fall back on their lengths
        long_ = F.char_length("q") >= 2 * e + 1
        left = words.where(long_).select("q", F.explode(grams(F.col("q"))).alias("g"))
        right = v.select("token", F.explode(grams(F.col("token"))).alias("g"))
        short = words.where(~long_)
        pairs = left.join(right, "g").select("q", "token").distinct().unionByName(edit_pairs(short, vocab, p, "lengths").select("q", "token"))
    else:
        raise ValueError(blocking)
    return pairs.withColumn("edit_dist", F.levenshtein("q", "token", e)).where("edit_dist >= 0")


def generate(qt: DataFrame, vocab: DataFrame, lexicon: DataFrame, p: RewriteParams = RewriteParams(), *, blocking: str = "deletions") -> DataFrame:
    """(query_id, pos, n, q, token, cnt, dist, log_p, rank): candidates, with the log of their likelihood among them.

    Ties in distance go to the more frequent token, then by the alphabet. A keyword without candidates has no row.
    """
    words = qt.select("q").distinct()
    edits = edit_pairs(words, vocab, p, blocking)
    related = words.join(lexicon, words["q"] == lexicon["term"]).select("q", F.col("related").alias("token"), "sem_dist").join(vocab.select("token").hint("merge"), "token", "left_semi")
    both = edits.join(related, ["q", "token"], "full").withColumn("dist", distance(F.col("edit_dist").cast("double"), F.col("sem_dist"), p)).select("q", "token", "dist")
    known = both.join(vocab.select("token", "cnt").hint("merge"), "token")
    order = Window.partitionBy("q").orderBy("dist", F.desc("cnt"), "token")
    top = known.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= p.m)
    top = top.withColumn("log_p", log_likelihood(F.col("dist"), p.eta, Window.partitionBy("q")))
    return qt.join(top, "q").select("query_id", "pos", "n", "q", "token", "cnt", "dist", "log_p", "rank")


def log_likelihood(dist: Column, eta: float, group) -> Column:
    """Log of exp(-eta dist) over its sum in the group."""
    return -F.lit(eta) * dist - F.log(F.sum(F.exp(-F.lit(eta) * dist)).over(group))


def lateral(qt: DataFrame, vocab: DataFrame, m: int) -> DataFrame:
    """(q, token, edit_dist): the m nearest tokens of each keyword by a lateral join."""
    near = vocab.select("token").withColumn("edit_dist", F.levenshtein(F.col("w.q").outer(), F.col("token"))).orderBy("edit_dist", "token").limit(m)
    return qt.select("q").distinct().alias("w").lateralJoin(near).select("q", "token", "edit_dist")
