"""Inputs on which a cut of the work shows."""

import random

import numpy as np

from topictree.llm import near_dup, suffix_dedup

rng = random.Random(11)
LEX = [a + b + c for a in "bdfgklmnprst" for b in "aeiou" for c in ("n", "r", "st", "l", "sh", "m")]


def prose(n):
    return [rng.choice(LEX) for _ in range(n)]


def test_links_that_no_lead_has_are_found(spark):
    p = prose(300)
    x = list(p)
    for k in range(0, 20, 5):
        x[k] = f"x{k}"
    y = list(x)  # near to x, too far from p
    for k in range(100, 125, 5):
        y[k] = f"y{k}"
    rows = {0: p, 1: x, 2: y}
    for k in range(3, 60):  # p stands in the middle of a large class
        rows[k] = list(p)
        rows[k][200 + k] = f"odd{k}"
    rows |= {100 + k: prose(60) for k in range(20)}
    text = {i: " ".join(w) for i, w in rows.items()}
    idf = np.ones(near_dup.WIDTH, dtype=np.float32)
    sim = lambda a, b: near_dup.similarity([text[a]], [text[b]], idf)[0]
    assert sim(0, 1) > 0.82 and sim(1, 2) > 0.82 and max(sim(k, 2) for k in (0, *range(3, 60))) < 0.78
    docs = spark.createDataFrame(list(text.items()), "doc_id bigint, text string")
    for how in ({}, {"block": 4}):  # 4: every large bucket in several blocks
        got = near_dup.near_classes(docs, **how).collect()
        assert {r.class_id for r in got if r.doc_id < 100} == {0} and len({r.class_id for r in got if r.doc_id >= 100}) == 20, how


def test_periodic_passages_are_one_span(spark):
    rows, want = [], {}
    for period in range(1, 32):
        passage = prose(period) * (1200 // period if period == 12 else 240 // period)
        for side in (0, 1):
            ahead = [f"a{period}-{side}-{k}" for k in range(10 + 7 * side)]
            doc = 2 * period + side
            rows.append((doc, " ".join([*ahead, *passage, *(f"z{period}-{side}-{k}" for k in range(12))])))
            want[doc] = (len(ahead), len(passage))
    got = suffix_dedup.repeats(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert sorted((r.doc_id, (r.start_word, r.n_words)) for r in got) == sorted(want.items())


def shared_words(texts, n):
    """Words of each text under any sequence of n words that another text has too."""
    where = {}
    for i, t in texts.items():
        w = t.split()
        for k in range(len(w) - n + 1):
            where.setdefault(tuple(w[k : k + n]), []).append((i, k))
    out = {i: set() for i in texts}
    for places in where.values():
        if len({i for i, _ in places}) > 1:
            for i, k in places:
                out[i].update(range(k, k + n))
    return out


def marked_words(rows):
    out = {}
    for r in rows:
        out.setdefault(r.doc_id, set()).update(range(r.start_word, r.start_word + r.n_words))
        for x in r.pieces:
            assert r.start_word <= x.start_word and x.start_word + x.n_words <= r.start_word + r.n_words and x.other_id != r.doc_id
    return out


def test_passages_that_need_two_neighbours_are_found(spark):
    """Neighbours that share one side only stand between two documents that share both."""
    texts, g = {}, random.Random(148)
    words = lambda n: [g.choice(LEX) for _ in range(n)]
    for k in range(0, 400, 4):
        a, key, b = words(30), words(20), words(30)
        texts |= {k: a + key + b, k + 1: words(5) + key + b, k + 2: a + key + words(5), k + 3: words(9) + a[-15:] + key + b[:15] + words(9)}
    texts = {i: " ".join(w) for i, w in texts.items()}
    got = marked_words(suffix_dedup.repeats(spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")).collect())
    want = shared_words(texts, 50)
    assert got == {i: x for i, x in want.items() if x} and all(want[k + 3] for k in range(0, 400, 4))


def test_random_tables_agree_with_brute_force(spark):
    g, texts = random.Random(5), {}
    lines = [[g.choice(LEX) for _ in range(g.randint(12, 45))] for _ in range(12)]
    for i in range(120):  # frequent lines in any order
        texts[i] = " ".join(x for k in range(g.randint(2, 6)) for x in g.choice(lines))
    got = marked_words(suffix_dedup.repeats(spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")).collect())
    assert got == {i: x for i, x in shared_words(texts, 50).items() if x}


def test_one_id_with_several_texts(spark):
    shared = " ".join(prose(60))
    rows = [(1, " ".join(prose(30)) + " " + shared), (1, shared + " " + " ".join(prose(90))), (2, " ".join(prose(10))), (2**53 + 1, " ".join(prose(5)) + " " + shared), (3, " ".join(prose(70))), (3, " ".join(prose(20)))]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    spans = suffix_dedup.repeats(docs)
    got = sorted((r.doc_id, r.start_word, r.n_words, r.other_id) for r in spans.collect())
    assert got == [(1, 0, 60, 1), (1, 30, 60, 1), (2**53 + 1, 5, 60, 1)]
    assert sum(shared in r.text for r in suffix_dedup.without_repeats(docs, spans).collect()) == 2
    near = near_dup.near_classes(docs)
    assert near.count() == len(rows)
    assert near_dup.one_of_each(docs).count() == len(rows)  # six texts, none near to another
    twice = docs.unionByName(docs).unionByName(spark.createDataFrame([(0, rows[0][1] + " end")], "doc_id bigint, text string"))
    got = {(r.doc_id, r.text) for r in near_dup.one_of_each(twice).collect()}
    assert got == {(0, rows[0][1] + " end"), *rows[1:]} and near_dup.one_of_each(twice).count() == len(rows)


def test_classes_at_the_threshold_agree_with_brute_force(spark):
    """Weighted Jaccard of all pairs under the operator's own weights, many of them next to 0.8."""
    g, texts = random.Random(3), {}
    for k in range(25):
        base = prose(120)
        for j in range(4):
            w = list(base)
            for p in g.sample(range(120), g.randint(1, 5)):
                w[p] = f"{k}v{j}p{p}"
            texts[4 * k + j] = " ".join(w)
    docs = spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")
    idf = near_dup.idf_table(docs, 0.25)
    label = {i: i for i in texts}
    close = 0
    for k in range(25):  # texts of different bases share nothing
        ids = range(4 * k, 4 * k + 4)
        for a in ids:
            for b in ids:
                v = near_dup.similarity([texts[a]], [texts[b]], idf)[0] if a < b else 0
                close += 0.75 <= v < 0.85
                if v >= 0.8:
                    old, new = max(label[a], label[b]), min(label[a], label[b])
                    label = {i: new if x == old else x for i, x in label.items()}
    got = {r.doc_id: r.class_id for r in near_dup.near_classes(docs).collect()}
    assert got == label and close > 10 and len(set(label.values())) > 25
