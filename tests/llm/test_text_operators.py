import hashlib

import numpy as np
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from graphkw.llm import decontaminate, html_text, near_dups, quality, simhash, suffix_dedup
from tests.llm.helpers import awkward, empty


def brute_removed(docs, length):
    """(removed mask) of each (doc_id, bytes) by looking at all windows."""
    first = {}
    for i, b in docs:
        for k in range(len(b) - length + 1):
            w = b[k : k + length]
            first[w] = min(first.get(w, i), i)
    out = []
    for i, b in docs:
        gone = np.zeros(len(b), bool)
        for k in range(len(b) - length + 1):
            if first[b[k : k + length]] < i:
                gone[k : k + length] = True
        out.append(gone)
    return out


def test_suffix_dedup_on_awkward_documents(spark):
    last = 1 << 62
    rows = [(d.doc_id, (d.text or "").encode()) for d in awkward(spark).collect()]
    want = []
    for (i, b), gone in zip(rows, brute_removed([(last if i is None else i, b) for i, b in rows], 50)):
        want.append((i or -1, len(b), hashlib.sha256(np.frombuffer(b, np.uint8)[~gone].tobytes()).hexdigest()))
    got = suffix_dedup.summaries(awkward(spark, extra=True).repartition(3)).collect()
    assert sorted((r.doc_id or -1, r.n_bytes, r.kept_sha256) for r in got) == sorted(want)
    assert suffix_dedup.summaries(empty(spark)).count() == 0
    assert suffix_dedup.remove_repeats(awkward(spark, extra=True)).count() == len(rows)


def test_suffix_dedup_on_shared_pieces(spark):
    rng = np.random.default_rng(1)
    pieces = ["".join(rng.choice(list("abcdé "), 70)) for _ in range(6)]
    docs = [(int(i), "".join(rng.choice(pieces, rng.integers(0, 5))) + "".join(rng.choice(list("ab"), 30))) for i in range(60)]
    raw = [(i, t.encode()) for i, t in docs]
    want = sorted((i, int(g.sum())) for (i, _), g in zip(raw, brute_removed(raw, 50)))
    got = suffix_dedup.summaries(spark.createDataFrame(docs, "doc_id long, text string").repartition(4)).collect()
    assert sorted((r.doc_id, sum(s["end"] - s["first"] for s in r.spans)) for r in got) == want


def test_suffix_dedup_without_the_commonest_anchors(spark):
    rng = np.random.default_rng(12)
    line = "the very same line of sixty and some bytes in every single document of all"
    docs = [(int(i), "".join(rng.choice(list("abc"), rng.integers(0, 40))) + line[rng.integers(0, 30) :] + "".join(rng.choice(list("xyz"), rng.integers(0, 60)))) for i in range(80)]
    docs += [(80 + i, "ab" * 60 + str(i % 3)) for i in range(6)]
    want = sorted((i, int(g.sum())) for (i, _), g in zip(docs, brute_removed([(i, t.encode()) for i, t in docs], 50)))
    stored = suffix_dedup.materialise(suffix_dedup.blocks(spark.createDataFrame(docs, "doc_id long, text string").repartition(4)))
    for most in (1, 5, 30):
        assert len(suffix_dedup.hot_anchors(stored, 50, 1, most)) > 0
        blocks, found = suffix_dedup.repeated_spans(spark.createDataFrame(docs, "doc_id long, text string").repartition(4), 50, 1, most)
        got = []
        for r in blocks.join(found, "block", "left").collect():
            rows = suffix_dedup.to_batch(bytes(r.blob))
            _, at, ids = suffix_dedup.text_bytes(rows)
            got += [(int(d), sum(b - a for a, b in g)) for d, g in zip(ids, suffix_dedup.spans([bytes(f) for f in r.found or []], at))]
        assert sorted(got) == want


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 5), st.integers(0, 60)), min_size=1, max_size=60))
def test_longest_previous_factor(rows):
    own = np.array([a for a, _ in rows])
    common = np.array([0, *[b for _, b in rows[1:]]])
    got = suffix_dedup.longest_previous_factor(own, common, 50) >= 50
    for i in range(len(own)):
        want = any(own[j] < own[i] and min(common[min(i, j) + 1 : max(i, j) + 1]) >= 50 for j in range(len(own)) if j != i)
        assert got[i] == want


def test_simhash_against_brute_force(spark):
    docs = [(r.doc_id, r.text) for r in awkward(spark).collect()] + [(100 + i, f"alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu {i // 3}") for i in range(30)]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = sorted((r.doc_id if r.doc_id is not None else -1, r.fp, r.component_id) for r in simhash.near_components(df).collect())

    def fp(t):
        w = (t or "").encode().lower().split()
        s = [b" ".join(w[k : k + 4]) for k in range(max(1, len(w) - 3))] if w else []
        h = [xxhash.xxh64_intdigest(x, 42) for x in s]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0

    fps = [fp(t) for _, t in docs]
    label = list(range(len(docs)))
    for _ in range(len(docs)):
        for i in range(len(docs)):
            for j in range(len(docs)):
                if (fps[i] ^ fps[j]).bit_count() <= 4:
                    label[i] = label[j] = min(label[i], label[j])
    least = {}
    for (i, _), c in zip(docs, label):
        if i is not None:
            least[c] = min(least.get(c, i), i)
    want = sorted((i if i is not None else -1, f - (1 << 64) if f >= 1 << 63 else f, least[c]) for (i, _), f, c in zip(docs, fps, label))
    assert got == want
    assert simhash.near_components(empty(spark)).count() == 0


def test_near_duplicates_keep_one_of_each_group(spark):
    words = [f"w{i}" for i in range(120)]
    near = words[:60] + ["changed"] + words[61:]
    far = [f"v{i}" for i in range(120)]
    rows = [(5, " ".join(words)), (3, " ".join(near)), (4, " ".join(far)), (9, " ".join(words)), (None, " ".join(words)), (7, None), (8, ""), (8, "")]
    df = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    kept = near_dups.keep_first(df)
    assert kept.columns == df.columns
    assert sorted(r.doc_id for r in kept.collect()) == [3, 4, 7]
    assert near_dups.keep_first(awkward(spark, extra=True)).count() > 0
    assert near_dups.keep_first(empty(spark)).count() == 0


def test_near_duplicates_lose_no_pair_at_the_threshold(spark):
    rows, want = [], []
    for g in range(400):  # 4 of 5, 12 of 15, 24 of 30 and 48 of 60 shingles shared: a similarity of 0.8 exactly
        n, more = ((4, 1), (12, 3), (24, 6), (48, 12))[g % 4]
        w = [f"g{g}x{k}" for k in range(n + more + 4)]
        rows += [(2 * g, " ".join(w[: n + 4])), (2 * g + 1, " ".join(w))]
        want.append(2 * g)
    for g in range(400, 430):  # around the size from which sketches are long
        n = (400, 409, 410, 480, 512, 513, 640, 800, 1600, 4000)[g % 10]
        w = [f"g{g}x{k}" for k in range(n + n // 4 + 4)]
        rows += [(2 * g, " ".join(w[: n + 4])), (2 * g + 1, " ".join(w))]
        want.append(2 * g)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r.doc_id for r in near_dups.keep_first(df).collect()) == want


def test_decontamination(spark):
    item = "seven green foxes quietly measured the copper bridge before the winter market opened again for strangers"
    edited = item.replace("copper", "silver").replace("winter", "summer")
    docs = spark.createDataFrame([(1, "intro words here " + item + " and more"), (2, "other text entirely without any of it"), (3, "x " + edited + " y"), (4, None), (5, "")], "doc_id long, text string")
    bench = spark.createDataFrame([(10, item), (11, None), (12, ""), (13, "tiny item")], "item_id long, text string")
    found = decontaminate.passages(docs, bench).collect()
    assert sorted((r.doc_id, r.item_id) for r in found) == [(1, 10), (3, 10)]
    assert {r.doc_id: round(r.similarity, 2) for r in found}[1] == 1.0
    assert sorted(r.doc_id for r in decontaminate.keep_clean(docs, bench).collect()) == [2, 4, 5]
    assert decontaminate.keep_clean(awkward(spark, extra=True), bench).count() == 13
    some = bench.union(bench).union(spark.createDataFrame([(None, item), (14, "other text entirely without"), (15, "intro words here seven green foxes")], "item_id long, text string"))
    whole = sorted(map(str, decontaminate.passages(docs, some).collect()))
    assert len(list(decontaminate.blocks(some, 4))) > 3 and whole == sorted(map(str, decontaminate.passages(docs, some, block_words=4).collect()))
    kept = sorted(r.doc_id for r in decontaminate.keep_clean(docs, some).collect())
    assert kept == sorted(r.doc_id for r in decontaminate.keep_clean(docs, some, block_words=4).collect()) == [4, 5]
    assert decontaminate.passages(empty(spark), bench).count() == 0 and decontaminate.passages(docs, bench.limit(0)).count() == 0


def test_decontamination_finds_all_that_an_alignment_finds():
    rng = np.random.default_rng(3)
    items = [[f"w{x}" for x in rng.integers(0, 90, n)] for n in (1, 2, 3, 4, 5, 9, 16, 30, 30, 41)]
    common = [f"t{x}" for x in range(24)]  # one template under many items, and one item many times
    items += [[*common[:12], f"u{k}", *common[12:]] for k in range(12)] + [items[7]] * 9
    seeds = decontaminate.Seeds(list(enumerate(" ".join(i) for i in items)))
    texts = []
    for i in items:
        for every in (2, 3, 4, 5):
            for kind in ("replace", "insert", "drop"):
                w = [y for k, x in enumerate(i) for y in ([x] if (k + 1) % every else {"replace": ["zz"], "insert": [x, "zz"], "drop": []}[kind])]
                texts.append([*rng.choice(["aa", "bb", "w3", "w5"], 70), *w, *rng.choice(["aa", "w7", "t4"], 70)])
    texts.append([*items[7], "zz", *items[7]])
    caught = 0
    for t in texts:
        ids = np.array([seeds.vocabulary.get(w, 0) for w in t])
        found = seeds.scan(" ".join(t))
        best = {i: max(r[1] for r in found if r[0] == i) for i in {r[0] for r in found}}
        for same, goal in seeds.items:
            like = decontaminate.align(goal, ids)[0] / (2 * len(goal))
            for i in same:
                assert best.get(i, 0) == (like if like >= 0.5 else 0)
                caught += like >= 0.5
    assert caught > 500
    assert sum(r[0] == 7 for r in seeds.scan(" ".join(texts[-1]))) == 2
    thirty = items[7]
    for every, like in ((4, 0.65), (5, 0.72)):
        edited = " ".join("zz" if k % every == every - 1 else w for k, w in enumerate(thirty))
        assert {i: round(x, 2) for i, x, _, _ in seeds.scan(edited)}[7] == like


def test_main_text():
    page = '<html><head><title>t</title></head><body><nav><a href=x>menu</a></nav><div class="cookie-notice">We use cookies</div><article><h1>Head</h1><p>One &amp; two<br><b>three</b><p>four\n  five</p></article><div class=sidebar>side</div><footer>foot'
    assert html_text.main_text(page) == "Head\nOne & two three\nfour five"
    bare = "<body><div id=menu><a href=a>a</a></div><div><h2>T</h2><p>A long enough paragraph of running text about something.</p><p>x</p></div><div id=comments><p>What a long comment this is, going on and on.</p></div>"
    assert html_text.main_text(bare) == "T\nA long enough paragraph of running text about something.\nx"
    for odd in (None, "", "<", "plain < text", "<p", "<script>x", "<p a='>", "</p></div>"):
        assert isinstance(html_text.main_text(odd), str)
    assert html_text.main_text("a < b") == "a < b"


def test_main_text_takes_every_part_of_an_article():
    one, two, three = ("A long enough paragraph of running text about " + x + " and what came of it in the end." for x in ("rivers", "bridges", "markets"))
    parts = f"<body><article><h2>One</h2><p>{one}</p></article><article><h2>Two</h2><p>{two}</p></article>"
    assert html_text.main_text(parts) == f"One\n{one}\nTwo\n{two}"
    around = f"<body><main><p>{one}</p><article><p>{two}</p></article><p>{three}</p></main>"
    assert html_text.main_text(around) == f"{one}\n{two}\n{three}"
    outside = f"<body><div><p>{one}</p><p>{two}</p></div><article><p>{three}</p></article>"
    assert html_text.main_text(outside) == f"{one}\n{two}\n{three}"


def test_names_are_hints_only():
    one, two, three = (f"A long enough paragraph of running text about {x}, told at some length and with care." for x in ("rivers", "bridges", "markets"))
    small = "<article><p>Nice text, thanks a lot for it!</p></article>"
    assert html_text.main_text(f'<body><div class="wrap no-sidebar"><article><p>{one}</p></article></div>') == one
    assert html_text.main_text(f'<body class="has-sidebar"><div class="sidebar-right"><article><p>{one}</p><p>{two}</p></article><div class="sidebar">Side</div></div>') == f"{one}\n{two}"
    assert html_text.main_text(f'<body><article><p>{one}</p><div class="related-story"><p>{two}</p></div></article>') == f"{one}\n{two}"
    assert html_text.main_text(f'<body><article><p>{one}</p><section class="comments"><article class="comment"><p>{two}</p></article></section></article>') == one
    assert html_text.main_text(f'<body><article><p>{one}</p></article><article class="comment"><p>{two}</p></article><article class="comment"><p>{three}</p></article>') == one
    assert html_text.main_text(f'<body><main><article><p>{one}</p></article></main><div id="comment-list"><p>{two}</p><p>{three}</p></div>') == one
    assert html_text.main_text(f'<body><form id="all"><div><p>{one}</p><p>{two}</p></div><input value="x"><select><option>pick</select></form>') == f"{one}\n{two}"
    assert html_text.main_text(f'<body><form><p>Your name here</p></form><div><p>{one}</p><p>{two}</p></div>') == f"{one}\n{two}"
    assert html_text.main_text(f'<body><h1>Head</h1><div class="entry"><p>{one}</p><p>{two}</p></div><div class="site-nav">Go</div><div class="ad-slot-3">Buy</div>') == f"Head\n{one}\n{two}"
    assert html_text.main_text(f"<body><p>{one}</p>" + small) != ""
    assert [html_text.named(x) for x in ("site-nav", "no-sidebar", "related-story", "commentList", "post", "ad", "download", "cookie_notice")] == [1, 0, 0, 2, 0, 1, 0, 1]


def test_density_sums_against_a_plain_tree():
    """Counts and sums of every node against definitions applied to each node by itself."""
    import math

    rng = np.random.default_rng(5)

    def make(depth):
        kids = []
        for _ in range(rng.integers(1, 4)):
            kind = rng.integers(0, 4)
            if kind == 0 or not depth:
                kids.append("".join(rng.choice(list("abc d"), rng.integers(1, 40))))
            else:
                kids.append((str(rng.choice(["div", "section", "a", "b"])), make(depth - 1)))
        return kids

    def text(kids):
        return "".join(k if isinstance(k, str) else text(k[1]) for k in kids)

    def tags(kids, only=None):
        return sum((only is None or k[0] == only) + tags(k[1], only) for k in kids if not isinstance(k, str))

    def linked(kids):
        return "".join("" if isinstance(k, str) else text(k[1]) if k[0] == "a" else linked(k[1]) for k in kids)

    def node(kids):
        n = html_text.Node("div")
        for k in kids:
            if isinstance(k, str):
                n.kids.append(k)
            else:
                child = node(k[1])
                child.tag = k[0]
                n.kids.append(child)
        return n

    def size(x):
        return len(x.replace(" ", ""))

    for _ in range(60):
        plan = make(4)
        root = node(plan)
        html_text.measure(root)
        share = size(linked(plan)) / max(size(text(plan)), 1)

        def check(n, kids):
            own = size(text(kids)) if n.tag == "a" else size(linked(kids))
            c, t, a = size(text(kids)), tags(kids), tags(kids, "a")
            assert (n.chars, n.tags, n.link_chars, n.link_tags) == (c, t, own, a)
            if c:
                base = math.log(c / max(c - own, 1) * own + share * c + math.e)
                if base <= 1.0001:  # no links at all
                    want = c / max(t, 1) * math.log(c * max(t, 1) + math.e)
                else:
                    want = c / max(t, 1) * math.log(c * max(t, 1) / (max(own, 1) * max(a, 1)) + 1e-9) / math.log(base)
                assert math.isclose(n.density, max(want, 0), rel_tol=1e-9)
            total = 0.0
            for child, k in zip(n.kids, kids):
                if not isinstance(k, str):
                    check(child, k[1])
                    total += child.density
            assert math.isclose(n.total, total, rel_tol=1e-12)

        check(root, plan)


def test_extract_keeps_rows(spark):
    pages = spark.createDataFrame([(1, "u", "<p>a</p>", "z"), (2, None, None, "z"), (2, None, None, "z")], "page_id long, url string, html string, text string")
    assert sorted((r.page_id, r.text) for r in html_text.extract(pages).collect()) == [(1, "a"), (2, ""), (2, "")]
    assert html_text.extract(pages.limit(0)).count() == 0


def test_quality_tables_are_plain_boosting():
    """The same trees, found by trying every pair of cuts over the rows, summed without tables."""
    rng = np.random.default_rng(1)
    x = rng.integers(0, 6, (300, 3)).astype(float)
    y = (x[:, 0] + 2 * (x[:, 1] > 2) + rng.normal(0, 1, 300) > 4).astype(float)
    model = quality.fit(x, y, bins=6, pairs=0, rounds=3, step=0.3)
    z = np.full(300, np.log((y.sum() + 1) / (302 - y.sum() - 1)))
    for _ in range(3):
        for f in range(3):
            p = 1 / (1 + np.exp(-z))
            b = np.searchsorted(model.edges[f], x[:, f], side="right")

            def gain(rows):
                return (y - p)[rows].sum() ** 2 / ((p * (1 - p))[rows].sum() + 1)

            leaves = [np.ones(300, bool)]
            bounds = [(0, len(model.edges[f]) + 1)]
            for _ in range(2):  # the best cut of any leaf, twice
                tries = [(gain(r & (b < c)) + gain(r & (b >= c)) - gain(r), -k, -c) for k, (r, (lo, hi)) in enumerate(zip(leaves, bounds)) for c in range(lo + 1, hi)]
                _, k, c = max(tries)
                k, c = -k, -c
                r, (lo, hi) = leaves.pop(k), bounds.pop(k)
                leaves, bounds = [*leaves, r & (b < c), r & (b >= c)], [*bounds, (lo, c), (c, hi)]
            step = np.zeros(300)
            for r in leaves:
                step[r] = 0.3 * (y - p)[r].sum() / ((p * (1 - p))[r].sum() + 1)
            z += step
    assert np.allclose(model.score(x), 1 / (1 + np.exp(-z)))


def test_quality_on_held_out_labels(spark):
    folder = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{folder}/documents.parquet"), spark.read.parquet(f"{folder}/labels.parquet")
    scored = quality.score(docs, quality.train(docs, labels)).join(labels, "doc_id").where("quality is not null and crc32(cast(cast(doc_id as string) as binary)) % 4 = 2")
    right = scored.selectExpr("avg(cast((score >= 0.7) = (quality = 1) as double)) as r").first().r
    assert right > 0.95


def test_quality_learns_and_takes_everything(spark):
    rng = np.random.default_rng(0)
    good = [" ".join(rng.choice(["river", "stone", "and", "the", "walks", "Slowly."], 40)) for _ in range(150)]
    bad = [" ".join(w.upper() + "!!" for w in rng.choice(["buy", "now", "cheap"], 40)) for _ in range(150)]
    rows = [(i, t) for i, t in enumerate(good + bad)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 150), 0) for i, _ in rows] + [(None, 1, 0), (7, None, 0)], "doc_id long, quality int, toxic int")
    model = quality.train(docs, labels)
    got = {r.doc_id: r.score for r in quality.score(docs, model).collect()}
    assert np.mean([(got[i] >= 0.7) == (i < 150) for i in got]) > 0.98
    assert all(0 <= r.score <= 1 for r in quality.score(awkward(spark, extra=True), model).collect())
    assert quality.keep_good(awkward(spark, extra=True), labels).columns == awkward(spark, extra=True).columns
    assert quality.score(empty(spark), model).count() == 0 and quality.keep_good(empty(spark), labels).count() == 0
    prior = quality.train(empty(spark), labels.limit(0))
    assert quality.score(docs, prior).agg(F.countDistinct("score")).first()[0] == 1


def test_leaders_find_the_components_of_all_pairs():
    rng = np.random.default_rng(8)
    for _ in range(30):
        base = [rng.integers(0, 1 << 60, 40).astype(np.uint64) for _ in range(3)]
        sets = []
        for _ in range(60):
            b = base[rng.integers(0, 3)].copy()
            b[rng.integers(0, 40, rng.integers(0, 7))] = rng.integers(0, 1 << 60, 1)
            sets.append(np.unique(b))
        sets.append(np.zeros(0, np.uint64))
        label = list(range(len(sets)))
        for _ in sets:
            for i in range(len(sets)):
                for j in range(i):
                    both = len(np.intersect1d(sets[i], sets[j]))
                    if both and both / (len(sets[i]) + len(sets[j]) - both) >= 0.8:
                        label[i] = label[j] = min(label[i], label[j])
        assert near_dups.similar_forest(sets).tolist() == label
        size, fp = np.array([len(s) for s in sets]), near_dups.unpack([near_dups.sketch(s) for s in sets])
        root = near_dups.coarse_roots(size, fp)
        assert all(root[i] == root[j] for i in range(len(sets)) for j in range(len(sets)) if label[i] == label[j] and size[i])


def test_long_sketches_rule_out_only_what_is_not_similar():
    rng = np.random.default_rng(9)
    for n in (410, 513, 1000, 5000, 20000):
        a = rng.integers(0, 1 << 62, n).astype(np.uint64)
        for share in (0.8, 0.9, 1.0):
            m = int(np.ceil(share * n))
            for b in (a[:m], np.concatenate((a[: int(np.ceil(n * 2 * share / (1 + share)))], rng.integers(0, 1 << 62, n - int(np.ceil(n * 2 * share / (1 + share)))).astype(np.uint64)))):
                both = len(np.intersect1d(a, b))
                if both >= 0.8 * (len(a) + len(b) - both):
                    assert near_dups.long_may_be_similar(near_dups.long_sketch(a), near_dups.long_sketch(b), len(a), len(b))
        other = rng.integers(0, 1 << 62, n).astype(np.uint64)
        assert not near_dups.long_may_be_similar(near_dups.long_sketch(a), near_dups.long_sketch(other), n, n)


def test_large_keys_with_long_and_short_sets():
    rng = np.random.default_rng(10)
    base = [rng.integers(0, 1 << 62, n).astype(np.uint64) for n in (500, 520, 505, 2000, 60)]
    base[2] = np.concatenate((base[1][:505], base[2][:0]))
    sets = []
    for b in base:
        for _ in range(12):
            c = b.copy()
            c[rng.integers(0, len(b), len(b) // 30)] = rng.integers(0, 1 << 62, 1)
            sets.append(np.unique(c))
    size = np.array([len(s) for s in sets])
    fp = near_dups.unpack([near_dups.sketch(s) for s in sets])
    root = near_dups.coarse_roots(size, fp)
    for i in range(len(sets)):
        for j in range(i):
            both = len(np.intersect1d(sets[i], sets[j]))
            if both >= 0.8 * (size[i] + size[j] - both):
                assert root[i] == root[j]


def test_blocks_hold_no_more_rows_than_they_can_number(spark):
    docs = spark.range(70_000).selectExpr("id as doc_id", "concat('w', id) as text").coalesce(1)
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 100_000)
    try:
        assert near_dups.keep_first(docs).count() == 70_000
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)


def test_links_of_large_keys_and_other_numbers_of_groups(spark):
    rng = np.random.default_rng(2)
    base = rng.integers(0, 1 << 62, 3)
    fps = set()
    while len(fps) < 240:  # groups of near copies, larger than LARGE
        f = int(base[rng.integers(0, 3)])
        for b in rng.choice(20, rng.integers(0, 6), replace=False):
            f ^= 1 << int(b)
        fps.add(f)
    fps = sorted(fps)
    label = list(range(len(fps)))
    pairs = [(i, j) for i in range(len(fps)) for j in range(i) if (fps[i] ^ fps[j]).bit_count() <= 4]
    for _ in range(8):
        for i, j in pairs:
            label[i] = label[j] = min(label[i], label[j])
    nodes = simhash.with_pivots(spark.createDataFrame([(f, 0) for f in fps], "fp long, least long"))
    for parts in (6, 7, 8):
        found = {r.node: r.root for r in simhash.components(simhash.links(nodes, parts=parts)).collect()}
        assert [found.get(f, f) for f in fps] == [fps[x] for x in label]
    assert simhash.parts_for(10) == 6 < simhash.parts_for(10**9) < simhash.parts_for(10**11)


def test_large_keys_join_only_what_may_be_similar():
    rng = np.random.default_rng(11)
    sets = []
    for n in (100, 400, 500, 520, 600, 900, 1000, 2500):
        for _ in range(25):  # each with a near copy; the others only share a passage
            own = rng.integers(0, 1 << 62, n).astype(np.uint64)
            near = own.copy()
            near[: n // 40] = rng.integers(0, 1 << 62, n // 40)
            sets += [np.unique(own), np.unique(near)]
    size = np.array([len(s) for s in sets])
    short = np.flatnonzero(size <= near_dups.SHORT)
    root = near_dups.coarse_roots(size[short], near_dups.unpack([near_dups.sketch(sets[i]) for i in short]))
    assert root.tolist() == [i - i % 2 for i in range(len(short))]  # the pairs of short sets, and nothing else
    order = np.argsort(size, kind="stable")
    order = order[size[order] > near_dups.SIMILARITY * near_dups.SHORT]
    label = near_dups.long_roots(size[order], [near_dups.long_sketch(sets[i]) for i in order])
    groups = {}
    for i, g in zip(order.tolist(), label.tolist()):
        groups.setdefault(g, set()).add(i)
    for i in order[size[order] > near_dups.SHORT].tolist():
        assert next(g for g in groups.values() if i in g) == {i - i % 2, i - i % 2 + 1}


def test_near_duplicates_through_large_keys(spark):
    rng = np.random.default_rng(12)
    passage, rows = [f"p{k}" for k in range(60)], []
    for g in range(180):  # one passage in all of them, so that its shingles are keys with more rows than are paired up
        n = (150, 600)[g % 2]
        w = passage + [f"g{g}x{k}" for k in range(n)]
        near = w[: 60 + n - n // 20] + [f"h{g}x{k}" for k in range(n // 20)]
        rows += [(2 * g, " ".join(w)), (2 * g + 1, " ".join(near))]
    df = spark.createDataFrame([rows[i] for i in rng.permutation(len(rows))], "doc_id long, text string")
    assert sorted(r.doc_id for r in near_dups.keep_first(df).collect()) == list(range(0, 360, 2))


def test_near_duplicates_by_fingerprint(spark):
    """Texts whose fingerprints link go, though fewer than 0.8 of their shingles are the same."""
    from graphkw.llm.near_dups import keep_first

    rows = [(1, "a b c d e f g " * 40 + "end"), (2, "a b c d e f g " * 60 + "other words here"), (3, " "), (4, "\n"), (5, " ".join(f"q{k}" for k in range(60)))]
    a, b = (set(simhash.shingle_hashes(t, 5).tolist()) for _, t in rows[:2])
    marks = [simhash.fingerprint(simhash.shingle_hashes(t, 4))[0] for _, t in rows]
    assert len(a & b) < 0.8 * len(a | b) and int(marks[0] ^ marks[1]).bit_count() <= 4
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r.doc_id for r in keep_first(df).collect()) == [1, 3, 5]
    component = {r.doc_id: r.component_id for r in simhash.near_components(df).collect()}
    assert component == {1: 1, 2: 1, 3: 3, 4: 3, 5: 5}
