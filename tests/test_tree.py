"""Counters, scores, decisions and cutoffs on hand-made corpora against plain Python."""

import collections
import math
import random

import pytest
from pyspark.sql import functions as F

from topictree.functions.columns import ancestors, log_sum_exp, parent_of, poisson_logpmf
from topictree.operators import cutoff, maintain, measures, router, search, signatures, stats
from topictree.operators.discriminants import discriminants, noise_terms, ranked, scored_terms, take_features
from topictree.plans.training import stratified, train

rng = random.Random(11)
TOPICS = {"/a/x": "apple pear plum", "/a/y": "apple fig grape", "/b/x": "stone rock sand", "/b/y": "stone iron steel"}
NOISE = "the of and to in is it that was for on with as at by from".split()


def body(node, n=14):
    own = TOPICS[node].split()
    return " ".join(rng.choice(own) if rng.random() < 0.4 else rng.choice(NOISE) for _ in range(n))


@pytest.fixture(scope="module")
def corpus(spark):
    rows = [(i, body(node := sorted(TOPICS)[i % 4]), node, (i // 4) % 3) for i in range(120)] + [(900, "", "/a/x", 0), (901, None, "/b/y", 2), (902, "unseen words only", "/b/x", 2)]
    return spark.createDataFrame(rows, "doc_id bigint, text string, node string, part bigint")


@pytest.fixture(scope="module")
def parts(spark, corpus):
    rows = corpus.collect()
    bags = stats.bag(corpus).join(corpus.select("doc_id", "part"), "doc_id").cache()
    own = corpus.where("part = 0").select("doc_id", "node")
    freq = stats.frequency(bags.where("part = 0"), own).cache()
    total = stats.totals(freq, own).cache()
    return rows, bags, own, freq, total, discriminants(freq, total).cache()


def up(node):
    p = node.strip("/").split("/")
    return ["/"] + ["/" + "/".join(p[: k + 1]) for k in range(len(p))]


def plain_counters(rows):
    c = collections.defaultdict(lambda: [0, 0, 0.0, 0.0])
    docs = collections.Counter()
    for r in rows:
        ws = (r.text or "").split()
        for node in up(r.node):
            docs[node] += 1
            for t, n in collections.Counter(ws).items():
                x = c[(node, t)]
                x[0] += 1
                x[1] += n
                x[2] += n / len(ws)
                x[3] += (n / len(ws)) ** 2
    return c, docs


def as_dict(freq):
    return {(r.node, r.term): (r.smc, r.snc, round(r.sf1, 9), round(r.sf2, 9)) for r in freq.collect()}


def test_path_functions(spark):
    df = spark.createDataFrame([("/",), ("/a",), ("/a/b/c",)], "n string")
    assert [r[0] for r in df.select(parent_of(F.col("n"))).collect()] == [None, "/", "/a/b"]
    assert [r[0] for r in df.select(ancestors(F.col("n"))).collect()] == [["/"], ["/", "/a"], ["/", "/a", "/a/b", "/a/b/c"]]
    x = spark.createDataFrame([([-20_000.0, -20_001.0],), ([3.0],)], "v array<double>").select(log_sum_exp(F.col("v"))).collect()
    assert x[0][0] == pytest.approx(-20_000 + math.log(1 + math.exp(-1))) and x[1][0] == pytest.approx(3.0)
    p = spark.range(20).select(poisson_logpmf(F.col("id"), F.lit(4.0)).alias("p")).collect()
    assert all(r.p == pytest.approx(k * math.log(4) - 4 - math.lgamma(k + 1), abs=1e-7) for k, r in enumerate(p))


def test_counters(parts, corpus):
    rows, bags, own, freq, total, _ = parts
    c, docs = plain_counters([r for r in rows if r.part == 0])
    assert as_dict(freq) == {k: (a, b, round(s, 9), round(q, 9)) for k, (a, b, s, q) in c.items()}
    assert {r.node: r.docs for r in total.collect()} == docs  # the empty document counts
    for r in freq.collect():
        assert r.smc <= r.snc and r.sf2 <= r.sf1 + 1e-12 <= r.smc + 1e-9
    inline = stats.bag(corpus, strategy="inline")
    key = ["doc_id", "term", "n", "len"]
    assert {tuple(r) for r in inline.select(*key).collect()} == {tuple(r) for r in bags.select(*key).collect()}
    exact = stats.frequency(bags.where("part = 0"), own, exact=True)
    assert {k: v[:2] for k, v in as_dict(exact).items()} == {k: v[:2] for k, v in as_dict(freq).items()}


def test_tokens(spark):
    d = spark.createDataFrame([(1, "The Cats and the dogs running"), (2, None)], "doc_id bigint, text string")
    assert stats.tokens(d, stop=["the", "and"]).collect()[0].terms == ["cats", "dogs", "running"]
    assert stats.tokens(d, stop=["the"], ngrams=2).collect()[0].terms == ["cats", "and", "dogs", "running", "cats and", "and dogs", "dogs running"]
    from topictree.functions.columns import stemmed

    assert stats.tokens(d, stemmer=stemmed).collect()[0].terms == ["the", "cat", "and", "the", "dog", "runn"]
    assert stats.tokens(d, ngrams=2).collect()[1].terms == []
    dic = stats.term_dictionary(stats.bag(d))
    assert stats.collisions(dic).count() == 0 and stats.decode(stats.encode(stats.bag(d)), dic).count() == 5


def test_scores_are_pairwise_scatter(parts):
    rows, _, _, freq, total, scores = parts
    c, docs = plain_counters([r for r in rows if r.part == 0])
    got = {(r.parent, r.term): r.fi for r in scores.collect()}
    for (parent, term), fi in got.items():
        kids = [k for k in docs if k != "/" and up(k)[-2] == parent]
        mean = {k: c[(k, term)][2] / docs[k] if (k, term) in c else 0.0 for k in kids}
        num = sum((mean[a] - mean[b]) ** 2 for i, a in enumerate(kids) for b in kids[:i])
        den = sum(max(0.0, c[(k, term)][3] / docs[k] - mean[k] ** 2) for k in kids if (k, term) in c)
        assert fi == pytest.approx(num / den if den > 1e-14 else 0.0, abs=1e-8)
    top = {r.parent: r.term for r in scores.where("rank = 1").collect()}
    assert top["/"] in {"apple", "stone"}
    a = {(r.parent, r.term): r["rank"] for r in scores.collect()}
    b = {(r.parent, r.term): r["rank"] for r in ranked(scores.drop("rank"), parts=3).collect()}
    assert a == b
    assert noise_terms(scores, 5).count() == scores.count() - take_features(scores, 5).count()
    for method in ("axis", "mi", "chi2", "freq", "random"):
        assert scored_terms(freq, total, method).count() == scores.count()


def test_lonely_class_and_one_off_terms(spark):
    rows = [(1, "solo a", "/one"), (2, "b c", "/two"), (3, "b d", "/two"), (4, "b e", "/two")]
    labels = spark.createDataFrame([(i, n) for i, _, n in rows], "doc_id bigint, node string")
    f = stats.frequency(stats.bag(spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id bigint, text string")), labels)
    t = stats.totals(f, labels)
    fi = {r.term: r.fi for r in scored_terms(f, t).collect()}
    assert fi["solo"] == 0 and fi["c"] == pytest.approx((2 - 1) * 1 / (3 - 1))
    assert {r.term: r.fi for r in scored_terms(f, t, on_zero_within="inf").collect()}["solo"] == math.inf


def plain_edges(r, rows, feats, kind="count"):
    c, docs = plain_counters(rows)
    words = collections.Counter((r.text or "").split())
    out = {}
    for parent, terms in feats.items():
        kids = sorted(k for k in docs if k != "/" and up(k)[-2] == parent)
        s = {}
        for k in kids:
            tokens = sum(v[1] for (n, _), v in c.items() if n == k)
            lexicon = sum(1 for n, _ in c if n == k)
            s[k] = math.log(docs[k] / sum(docs[x] for x in kids))
            for t in terms:
                if kind == "count":
                    s[k] += words[t] * math.log((1 + (c[(k, t)][1] if (k, t) in c else 0)) / (tokens + lexicon)) if words[t] else 0
                else:
                    theta = (1 + (c[(k, t)][0] if (k, t) in c else 0)) / (2 + docs[k])
                    s[k] += math.log(theta if words[t] else 1 - theta)
        m = max(s.values())
        z = m + math.log(sum(math.exp(v - m) for v in s.values()))
        out.update({k: v - z for k, v in s.items()})
    return out


@pytest.mark.parametrize("kind", ["count", "presence"])
def test_posteriors(parts, corpus, kind):
    rows, bags, _, freq, total, scores = parts
    feats = collections.defaultdict(set)
    for r in scores.where("rank <= 6").collect():
        feats[r.parent].add(r.term)
    m = router.node_models(freq, total, take_features(scores, 6), kind=kind)
    test = corpus.where("part = 2")
    grouped, flat = ({(r.doc_id, r.child): r.logp for r in router.edges(bags.where("part = 2"), test, m, layout=x).collect()} for x in ("grouped", "per_child"))
    assert grouped.keys() == flat.keys() and all(flat[k] == pytest.approx(v, abs=1e-9) for k, v in grouped.items())
    for r in [r for r in rows if r.part == 2]:
        want = plain_edges(r, [x for x in rows if x.part == 0], feats, kind)
        assert {k: pytest.approx(v, abs=1e-8) for k, v in want.items()} == {c: v for (d, c), v in grouped.items() if d == r.doc_id}
    sums = collections.defaultdict(float)
    for (d, c), v in grouped.items():
        sums[(d, up(c)[-2])] += math.exp(v)
    assert all(v == pytest.approx(1) for v in sums.values())


def test_ways_down(parts, corpus):
    rows, bags, _, freq, total, scores = parts
    m = router.node_models(freq, total, take_features(scores, 8))
    test = corpus.where("part = 2")
    ways = {h: {r.doc_id: (r.leaf, round(r.logp, 8)) for r in router.classify(bags.where("part = 2"), test, m, h, beam=1).collect()} for h in ("best_leaf", "best_first", "greedy", "beam", "confident")}
    truth = {r.doc_id: r.node for r in rows if r.part == 2}
    assert ways["best_leaf"] == ways["best_first"] and ways["greedy"] == ways["beam"] and ways["best_leaf"].keys() == truth.keys()
    assert sum(ways["best_leaf"][d][0] == n for d, n in truth.items()) / len(truth) > 0.8
    assert all(ways["best_leaf"][d][1] >= ways["greedy"][d][1] - 1e-8 for d in truth)
    assert any(leaf.count("/") < 2 for leaf, _ in ways["confident"].values()) or ways["confident"].keys() == truth.keys()


def test_greedy_can_miss_the_best_leaf(spark):
    kids = spark.createDataFrame([("/", "/a"), ("/", "/b"), ("/a", "/a/x"), ("/a", "/a/y"), ("/b", "/b/x")], "parent string, node string")
    edge = spark.createDataFrame([(1, "/", "/a", math.log(0.55)), (1, "/", "/b", math.log(0.45)), (1, "/a", "/a/x", math.log(0.5)), (1, "/a", "/a/y", math.log(0.5)), (1, "/b", "/b/x", 0.0)], "doc_id bigint, parent string, child string, logp double")
    best = router.best(router.leaf_scores(edge, router.Model(None, kids))).collect()
    assert best[0].leaf == "/b/x" and best[0].logp == pytest.approx(math.log(0.45))


def test_one_pass_cutoff_equals_refitting(parts, corpus):
    _, bags, _, freq, total, scores = parts
    held = corpus.where("part = 1")
    for lexicon in ("class", "parent"):
        curve = collections.defaultdict(dict)
        for r in cutoff.cutoff_curve(bags.where("part = 1"), held, scores, freq, total, lexicon=lexicon).collect():
            curve[r.parent][r.k] = r.errors
        ks = [0, 1, 2, 5, 12, 40]
        for r in cutoff.cutoff_grid(bags.where("part = 1"), held, scores, freq, total, ks, lexicon=lexicon).collect():
            assert curve[r.parent][max(k for k in curve[r.parent] if k <= r.k)] == r.errors, (lexicon, r)
    best = {r.parent: r for r in cutoff.best_cutoff(cutoff.cutoff_curve(bags.where("part = 1"), held, scores, freq, total)).collect()}
    assert best["/"].errors <= min(curve["/"].values()) + 1 and best["/"].k_star > 0


def test_signed_logs_equal_retraining(parts, corpus):
    _, bags, own, freq, _, _ = parts
    later = corpus.where("part = 1").select("doc_id", "node")
    both = stats.frequency(bags.where("part < 2"), corpus.where("part < 2").select("doc_id", "node"))
    added = maintain.fold(freq.unionByName(maintain.ingest(bags.where("part = 1"), later)))
    assert as_dict(added) == as_dict(both)
    assert as_dict(maintain.fold(added.unionByName(maintain.retract(bags.where("part = 1"), later, later)))) == as_dict(freq)
    new = own.withColumn("node", F.when(F.col("node") == "/a/x", "/b/y").otherwise(F.col("node")))
    moved = maintain.fold(freq.unionByName(maintain.relabel(bags, own, new)))
    assert as_dict(moved) == as_dict(stats.frequency(bags.where("part = 0"), new))
    for target in ("/b", "/b/y", "/"):
        graft = own.withColumn("node", maintain.moved(F.col("node"), "/a/x", target))
        assert as_dict(maintain.regraft(freq, "/a/x", target)) == as_dict(stats.frequency(bags.where("part = 0"), graft)), target


def test_many_labels_count_once(spark):
    bags = stats.bag(spark.createDataFrame([(1, "w w z")], "doc_id bigint, text string"))
    labels = spark.createDataFrame([(1, "/a/x"), (1, "/a/y")], "doc_id bigint, node string")
    f = {(r.node, r.term): r.snc for r in stats.frequency(bags, labels, many=True).collect()}
    assert f[("/", "w")] == f[("/a", "w")] == f[("/a/x", "w")] == 2


def test_leave_one_out_equals_refit(parts, corpus):
    rows, bags, own, freq, total, scores = parts
    feats = take_features(scores, 6)
    loo = {(r.doc_id, r.child): r.logp for r in router.leave_one_out(bags.where("part = 0"), own, freq, total, feats).collect()}
    names = collections.defaultdict(set)
    for r in feats.collect():
        names[r.parent].add(r.term)
    train_rows = [r for r in rows if r.part == 0]
    for r in train_rows[:6]:
        want = plain_edges(r, [x for x in train_rows if x.doc_id != r.doc_id], {p: names[p] for p in up(r.node)[:-1]})
        for c, v in want.items():
            assert loo[(r.doc_id, c)] == pytest.approx(v, abs=1e-8)


def test_signatures(spark, parts, corpus):
    _, bags, _, freq, total, _ = parts
    sig = signatures.signature(bags.where("part = 2"), freq, total, "/", 3).collect()
    theta = {r.term: (1 + r.smc) / (2 + 41) for r in freq.where("node = '/'").collect()}
    by = collections.defaultdict(list)
    for r in sorted(sig, key=lambda r: r.pos):
        by[r.doc_id].append(r.term)
    mine = {r.doc_id: {x.term for x in bags.where(F.col("doc_id") == r.doc_id).collect()} for r in sig[:2]}
    for d, ws in mine.items():
        assert by[d] == sorted(ws & theta.keys(), key=lambda t: (round(theta[t], 9), t))[:3]
    sets = corpus.where("part = 2").select("doc_id", F.col("node").alias("set_id"))
    for p in ("normal", "exact"):
        out = signatures.signature_set(bags.where("part = 2"), sets, freq, total, "/", 2, pvalue=p).collect()
        assert {r.term for r in out if r.set_id == "/b/y"} & {"iron", "steel"} and all(0 <= r.p <= 1 for r in out)
    flat = sets.withColumn("set_id", F.regexp_replace("set_id", "/", ""))
    d = {r.set_id: r.term for r in signatures.digest(bags, flat, 1).collect()}
    assert d["by"] in {"iron", "steel", "stone"}


def test_measures(spark):
    rows = [(1, "/a"), (1, "/b"), (2, "/a"), (3, "/c"), (4, "/b")]
    truth = spark.createDataFrame(rows, "doc_id bigint, node string")
    order = {1: "/a /c /b", 2: "/a /b /c", 3: "/b /c /a", 4: "/c /b /a"}
    ranked_ = spark.createDataFrame([(d, n, k + 1) for d, s in order.items() for k, n in enumerate(s.split())], "doc_id bigint, node string, rank int")
    pr = measures.precision_recall(ranked_, truth, [1, 2, 3])
    assert {r.k: (r.hits, r.returned) for r in pr.collect()} == {1: (2, 4), 2: (4, 8), 3: (5, 12)}
    assert measures.break_even(pr).collect()[0].value == pytest.approx(0.5)
    judged = spark.createDataFrame([("/a/x", "/a/x"), ("/a/x", "/a/y"), ("/b", "/a/x")], "truth string, judged string")
    assert measures.micro_recall(judged).collect()[0].value == pytest.approx(1 / 3)
    assert {(r.depth, r.docs) for r in measures.level_errors(judged).collect()} == {(2, 1), (1, 1)}


def test_printed_diagonals(spark):
    # fixed values: row percentages on the diagonal of two printed tables, twelve leaves each
    cosine, tree = [51, 27, 47, 65, 57, 41, 59, 49, 53, 33, 87, 29], [80, 55, 63, 82, 55, 48, 81, 72, 57, 47, 92, 61]
    for values, mean in ((cosine, 598 / 12), (tree, 793 / 12)):
        rows = [(str(k), str(k), float(v)) for k, v in enumerate(values)] + [(str(k), "other", 100.0 - v) for k, v in enumerate(values)]
        assert measures.macro_recall(spark.createDataFrame(rows, "truth string, judged string, row_pct double")).collect()[0].value == pytest.approx(mean)


def test_search_and_profiles(spark, parts, corpus):
    _, bags, _, _, _, _ = parts
    docs = {r.doc_id: set((r.text or "").split()) for r in corpus.collect()}
    got = {r.doc_id for r in search.search(bags, ["apple", "the"], ["pear"], labels=corpus, within="/a").collect()}
    assert got == {d for d, w in docs.items() if {"apple", "the"} <= w and "pear" not in w and d % 4 < 2}
    routed = corpus.select("doc_id", F.col("node").alias("leaf"))
    history = corpus.select((F.col("doc_id") % 2).alias("user_id"), "doc_id")
    p = search.profiles(history, routed, min_weight=0.4)
    assert {(r.user_id, r.node) for r in p.collect()} >= {(0, "/a/x"), (1, "/a/y")}
    assert search.notify(routed.where("doc_id = 0"), p).collect()[0].node == "/a/x"
    full = search.profiles(history, routed)
    assert search.recommend(full).where("user_id = 0 and pos = 1").count() == 1


def test_long_documents_stay_finite(spark, parts):
    _, _, _, freq, total, scores = parts
    d = spark.createDataFrame([(1, "apple pear the of " * 5000)], "doc_id bigint, text string")
    m = router.node_models(freq, total, take_features(scores, None))
    out = router.edges(stats.bag(d), d, m).collect()
    assert all(math.isfinite(r.logp) for r in out) and {r.child: r.logp for r in out}["/a"] == pytest.approx(0)


def test_policy_limits_and_split(spark, parts, corpus):
    _, _, _, freq, _, scores = parts
    p = maintain.CompactionPolicy(max_rows=1000)
    assert p.should_fold(500, 400, 200) and not maintain.CompactionPolicy(ratio=1.0).should_fold(100, 0, 10)
    p.learn(100, 20)
    assert p.ratio == pytest.approx(0.25)
    assert all(not r.refresh and r.kept == 1 for r in maintain.should_refresh(scores, scores).collect())
    n = stratified(corpus, 10, 5).groupBy("node", "part").count().collect()
    assert all(r["count"] == 10 for r in n if r.part == 0) and all(r["count"] == 5 for r in n if r.part == 1)
    assert stats.check_limits(freq, corpus).collect()[0].terms_fit


def test_plans_have_no_cartesian_and_push_columns(spark, corpus, tmp_path):
    path = str(tmp_path / "c.parquet")
    corpus.withColumn("unused_col", F.lit("x")).write.parquet(path)
    plan = stats.frequency(stats.bag(spark.read.parquet(path)), spark.read.parquet(path).select("doc_id", "node"))._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "unused_col" not in plan and "Python" not in plan
    assert train(corpus.drop("part").withColumn("part", F.lit(0).cast("bigint"))).scores.count() > 0


def test_prefix_sums_by_blocks(spark):
    rows = [(g, k, (k * 7) % 5 + 1) for g in ("a", "b") for k in range(1, 40)]
    df = spark.createDataFrame(rows, "g string, rank bigint, n bigint")
    for keys in (["g"], []):
        got = stats.prefix_sums(df if keys else df.where("g = 'a'"), keys, "rank", "n", "upto", block=4).collect()
        for r in got:
            assert r.upto == sum(n for g, k, n in rows if g == r.g and k <= r["rank"])


def test_ranks_by_parts_are_the_same(parts):
    from topictree.operators.discriminants import rank_parts

    _, _, _, freq, total, scores = parts
    want = sorted(map(tuple, scores.collect()))
    assert sorted(map(tuple, discriminants(freq, total, parts=5).collect())) == want
    assert rank_parts(total) is None and rank_parts(total, rows=2) > 2


def test_upsert_and_compaction(parts):
    _, bags, _, freq, _, _ = parts
    log = maintain.ingest(bags.where("part = 1"), parts[1].select("doc_id").distinct().limit(0).selectExpr("doc_id", "'/a/x' as node"))
    assert maintain.upsert(freq, log).count() == freq.count()
    log = maintain.negative(freq.where("node = '/a/x'"))
    a = {(r.node, r.term): r.smc for r in maintain.upsert(freq, log).collect()}
    b = {(r.node, r.term): r.smc for r in maintain.fold(freq.unionByName(log)).collect()}
    assert a == b and not any(n == "/a/x" for n, _ in a)
    c = maintain.compaction(freq, log).first()
    assert c.logged == freq.count() + c.appended and c.folded == len(b) and c.ratio == pytest.approx(c.folded / c.logged)


def test_budget_split_keeps_within_and_beats_common_prefixes(parts, corpus):
    rows, bags, own, freq, total, scores = parts
    held = corpus.where("part = 1").select("doc_id", "node")
    curve = cutoff.cutoff_curve(bags.where("part = 1"), held, scores, freq, total).cache()
    for budget in (5, 40, 10_000):
        got = router.budget_split(curve, freq, scores, budget).collect()
        assert sum(r.cells for r in got) <= budget and len(got) == 3
        errors = sum(r.errors for r in got)
        at = {}
        for r in curve.collect():
            at.setdefault(r.parent, []).append((r.k, r.errors))
        per = {}
        for r in scores.collect():
            kids = {x.node for x in freq.where(freq.term == r.term).collect() if x.node != "/" and (x.node.rsplit("/", 1)[0] or "/") == r.parent} if budget == 40 else set()
            per.setdefault(r.parent, {})[r["rank"]] = len(kids)
        if budget == 10_000:
            assert errors == sum(min(e for _, e in v) for v in at.values())
        if budget == 40:
            for k in range(0, 12):  # one length for all nodes
                cells = sum(sum(n for rank, n in p.items() if rank <= k) for p in per.values())
                if cells <= budget:
                    assert errors <= sum(max(v, key=lambda x: (x[0] <= k, x[0]))[1] for v in at.values())


def test_cross_validation_sums_the_folds(spark, corpus):
    from topictree.functions.columns import fold_of
    from topictree.plans.training import cross_validated

    grid = [0, 3, 50]
    got = {(r.parent, r.k): (r.errors, r.held_out) for r in cross_validated(corpus, grid).collect()}
    bags, want = stats.bag(corpus).cache(), collections.defaultdict(lambda: [0, 0])
    fold = fold_of(F.concat(F.lit("cv-"), F.col("doc_id").cast("string")), 3)
    for k in range(3):
        own, held = corpus.where(fold != k).select("doc_id", "node"), corpus.where(fold == k).select("doc_id", "node")
        freq = stats.frequency(bags.where(fold != k), own)
        total = stats.totals(freq, own)
        for r in cutoff.cutoff_grid(bags.where(fold == k), held, discriminants(freq, total), freq, total, grid).collect():
            want[r.parent, r.k][0] += r.errors
            want[r.parent, r.k][1] += r.held_out
    assert got == {k: tuple(v) for k, v in want.items()}


def test_threshold_curve(spark):
    scored = spark.createDataFrame([(1, "/a", math.log(0.7)), (1, "/b", math.log(0.3)), (2, "/a", math.log(0.4)), (2, "/b", math.log(0.6))], "doc_id bigint, node string, logp double")
    truth = spark.createDataFrame([(1, "/a"), (2, "/a"), (2, "/b")], "doc_id bigint, node string")
    got = {r.threshold: (r.returned, r.hits, r.precision, r.recall) for r in measures.threshold_curve(scored, truth, [0.35, 0.65, 0.9]).collect()}
    assert got == {0.35: (3, 3, 1.0, 1.0), 0.65: (1, 1, 1.0, pytest.approx(1 / 3))}


def test_truncated_svd_agrees_with_numpy(parts):
    import numpy as np

    from topictree.baselines.latent import truncated_svd

    rows = parts[1].select("doc_id", "term", "frac").collect()
    docs, terms = sorted({r.doc_id for r in rows}), sorted({r.term for r in rows})
    x = np.zeros((len(docs), len(terms)))
    for r in rows:
        x[docs.index(r.doc_id), terms.index(r.term)] = r.frac
    u, s, _ = np.linalg.svd(x, full_matrices=False)
    z, values = truncated_svd(parts[1], r=3, extra=12, passes=4)
    assert np.allclose(values, s[:3], rtol=2e-3)
    got = {r.doc_id: r.z for r in z.collect()}
    mine = np.array([got[d] for d in docs])
    for k in range(2):
        assert abs(np.corrcoef(mine[:, k], u[:, k])[0, 1]) > 0.99


def test_labels_dealt_by_shares(spark):
    from topictree.operators.discriminants import dealt_labels

    labels = spark.createDataFrame([(i, "/a" if i % 4 else "/b") for i in range(4000)], "doc_id bigint, node string")
    n = {r.node: r["count"] for r in dealt_labels(labels, 1).groupBy("node").count().collect()}
    assert sum(n.values()) == 4000 and abs(n["/a"] - 3000) < 120
    a, b = ({r.doc_id: r.node for r in dealt_labels(labels, k).collect()} for k in (1, 2))
    assert a != b


def test_large_trees_are_walked(parts, corpus, monkeypatch):
    _, bags, _, freq, total, scores = parts
    m = router.node_models(freq, total, take_features(scores, 20))
    docs = corpus.where("part = 2").select("doc_id")
    want = sorted((r.doc_id, r.leaf, round(r.logp, 6)) for r in router.classify(bags.where("part = 2"), docs, m).collect())
    monkeypatch.setattr(router, "GRID_NODES", 2)
    assert sorted((r.doc_id, r.leaf, round(r.logp, 6)) for r in router.classify(bags.where("part = 2"), docs, m).collect()) == want


def test_patterns_match_one_path(spark, tmp_path):
    """A folder with a slash at its end, beside one whose name begins alike; and one file alone."""
    from topictree.streaming.stream import as_pattern, file_stream, run

    for name in ("plain", "plain2"):
        spark.range(5).coalesce(1).write.parquet(str(tmp_path / name))
    one = next(str(p) for p in (tmp_path / "plain2").iterdir() if p.name.startswith("part-"))
    for k, at in enumerate((str(tmp_path / "plain") + "/", one)):
        out = str(tmp_path / f"out-{k}")
        run(file_stream(spark, at, "id bigint"), lambda b, number, out=out: b.write.mode("append").parquet(out))
        assert spark.read.parquet(out).count() == 5
    assert as_pattern("/a[1]/b/") == "/a\\[1\\]/[b]"


def test_no_plan_has_one_task_for_growing_rows(spark, parts, corpus):
    """Exchanges to a single partition stand only before aggregates of one row or windows over blocks; no nested loops over documents."""
    _, bags, own, freq, total, scores = parts
    m = router.node_models(freq, total, take_features(scores, 20))
    plans = {
        "ranks": discriminants(freq, total, parts=3),
        "edges at a level": router.edges(bags, own, m, at=own.selectExpr("doc_id", "concat('/', substring(node, 2, 0)) as parent")),
        "signatures": signatures.signature_set(bags, own.withColumnRenamed("node", "set_id"), freq, total),
        "recommend": search.recommend(search.profiles(own.selectExpr("doc_id % 7 as user_id", "doc_id"), own.withColumnRenamed("node", "leaf"))),
        "upsert": maintain.upsert(freq, freq),
    }
    for name, df in plans.items():
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan and "SinglePartition" not in plan, name


def test_topic_of_agrees_with_the_plan(parts, corpus):
    from topictree.functions.udfs import topic_of

    _, bags, _, freq, total, scores = parts
    m = router.node_models(freq, total, take_features(scores, 20))
    want = {r.doc_id: r.leaf for r in router.classify(bags, corpus.select("doc_id"), m).collect()}
    assert {r.doc_id: r.leaf for r in corpus.select("doc_id", topic_of(m)("text").alias("leaf")).collect()} == want
    with pytest.raises(ValueError):
        topic_of(m, max_cells=3)


def test_counted_lists(spark):
    docs = spark.createDataFrame([(1, "b a b"), (2, ""), (3, None), (2**53 + 1, "é É x")], "doc_id bigint, text string")
    got = sorted(map(tuple, stats.bag(docs, strategy="inline").collect()))
    assert got == sorted(map(tuple, stats.bag(docs).collect())) and (2**53 + 1, "é", 2, 3, 2 / 3) in got


def test_growing_tables_are_merged_not_broadcast(spark, corpus, tmp_path):
    """However much Spark may broadcast, only nations and regions go through the driver; dealt rows aren't counted by running their shuffle."""
    from topictree.sources import tables

    d = str(tmp_path)
    made = {
        "lineitem": ([(1, 1), (1, 2), (2, 2), (3, 1), (4, 1)], "l_orderkey bigint, l_partkey bigint"),
        "part": ([(1, "red pin"), (2, "blue pin")], "p_partkey bigint, p_name string"),
        "orders": ([(1, 1), (2, 2), (3, None), (4, 9)], "o_orderkey bigint, o_custkey bigint"),
        "customer": ([(1, 1), (2, 2), (3, 1)], "c_custkey bigint, c_nationkey int"),
        "nation": ([(1, "PERU", 1), (2, "CHINA", 2)], "n_nationkey int, n_name string, n_regionkey int"),
        "region": ([(1, "AMERICA"), (2, "ASIA")], "r_regionkey int, r_name string"),
    }
    for name, (rows, kind) in made.items():
        spark.createDataFrame(rows, kind).write.parquet(f"{d}/{name}.parquet")
    own = corpus.select("doc_id", "node")
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "1g")
    try:
        orders = tables.order_tree(spark, d)
        assert plan(orders).count("BroadcastHashJoin") == 2 and plan(orders).count("SortMergeJoin") == 3
        for many in (False, True):
            assert "BroadcastHashJoin" not in plan(stats.frequency(stats.bag(corpus), own, many=many))
        assert {(r.doc_id, " ".join(sorted(r.text.split())), r.node) for r in orders.collect()} == {(1, "blue pin pin red", "/AMERICA/PERU"), (2, "blue pin", "/ASIA/CHINA")}
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    spark.sparkContext.setJobGroup("dealt", "dealt")
    try:
        dealt = spark.range(10).groupBy("id").count()
        assert tables.spread(dealt) is dealt and not spark.sparkContext.statusTracker().getJobIdsForGroup("dealt")
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)


def test_notify_makes_no_pairs_before_the_answer(spark):
    """The same as pair by pair, for documents of several topics, repeated rows and users without an id; no exchange or group holds (document, user)."""
    leaves = ["/a/x", "/a/y", "/a/x/deep", "/b/x", "/b", "/c", None]
    draw = random.Random(5)
    routed = [(None if i == 59 else i, draw.choice(leaves)) for i in range(60) for _ in range(1 + i % 3)] + [(1, "/a/x"), (1, "/a/x")]
    wanted = [(None if u == 24 else u, node) for u in range(25) for node in draw.sample(["/", "/a", "/a/x", "/a/y", "/b", "/b/x", "/d"], 1 + u % 3)] + [(3, "/a"), (3, "/a")]
    plain = {}
    for doc, leaf in routed:
        for user, node in wanted if leaf else []:
            if node in up(leaf):
                plain[doc, user] = max(plain.get((doc, user), "/"), node, key=lambda n: (len(n), n))
    got = search.notify(spark.createDataFrame(routed, "doc_id bigint, leaf string"), spark.createDataFrame(wanted, "user_id bigint, node string"))
    rows = got.collect()
    assert got.columns == ["doc_id", "user_id", "node"] and len(rows) == len(plain) and {(r.doc_id, r.user_id): r.node for r in rows} == plain
    plan = got._jdf.queryExecution().executedPlan().toString()
    held = [line for line in plan.splitlines() if "Exchange" in line or "Aggregate" in line]
    assert held and not any("doc_id#" in line and "user_id#" in line for line in held) and "CartesianProduct" not in plan
