"""Array kernels, tilings, packing and chains against brute force; no Spark."""

import itertools
import math
import random

import numpy as np
import pytest

from topictree.llm import decontamination, html_extraction, kernel, language_model, near_dup, packing, quality, suffix_dedup, toxicity

rng = random.Random(3)
WORDS = ["alpha", "beta", "gamma", "delta", "the", "of", "and", "señor", "été", "x"]


def text(n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


def test_words_agree_with_split():
    texts = ["", "  A b\tc\n", "one", "été É", "x" * 10_000, "a\x0bb\x0cc\rd", text(300)]
    w = kernel.words(texts)
    import re

    for k, t in enumerate(texts):
        own = [w.text(j) for j in range(w.first[k], w.first[k + 1])]
        assert own == [x for x in re.split(r"[\x20\x09-\x0D]+", t) if x]
    h = dict(zip([w.text(j) for j in range(len(w.hash))], w.hash.tolist(), strict=True))
    low = {}
    for x, v in h.items():
        low.setdefault(x.translate({c: c + 32 for c in range(65, 91)}), set()).add(v)
    assert all(len(v) == 1 for v in low.values()) and len({next(iter(v)) for v in low.values()}) == len(low)
    assert len(kernel.words([]).hash) == 0


def test_grams_stay_within_rows():
    w = kernel.words(["a b c", "a b c", "b c"])
    h, at = kernel.grams(w, 2)
    assert at.tolist() == [0, 1, 3, 4, 6] and h[0] == h[2] and h[1] == h[3] == h[4] != h[0]
    assert len(kernel.grams(w, 9)[0]) == 0


def brute_coverage(doc, item, k):
    """Greedy tiling by trying every pair of positions, longest first."""
    used_d, used_i, total = set(), set(), 0
    while True:
        best = (0, 0, 0)
        for i in range(len(doc)):
            for j in range(len(item)):
                n = 0
                while i + n < len(doc) and j + n < len(item) and doc[i + n] == item[j + n] and i + n not in used_d and j + n not in used_i:
                    n += 1
                if n > best[0]:
                    best = (n, i, j)
        if best[0] < k:
            return total
        n, i, j = best
        used_d |= set(range(i, i + n))
        used_i |= set(range(j, j + n))
        total += n


def test_tiling_agrees_with_brute_force():
    for _ in range(40):
        doc, item = text(rng.randint(5, 40)), text(rng.randint(5, 20))
        index = decontamination.ItemIndex([7], [item], 3, 0.01)
        found = decontamination.findings([1], [doc], index, 0.01)
        want = brute_coverage(doc.split(), item.split(), 3) / len(item.split())
        assert (found[0][2] if found else 0) == pytest.approx(want)


def test_common_seeds_lose_nothing(monkeypatch):
    """Items with common stems against brute force over all pairs, with few and many common seeds."""
    for common in (0, 1, 2, 1000):
        monkeypatch.setattr(decontamination, "COMMON", common)
        for _ in range(10):
            stem = text(6)
            items = [stem + " " + text(rng.randint(0, 9)) for _ in range(6)] + [text(8), "", "of", stem]
            docs = [text(30) + " " + stem + " " + text(10), items[0] + " " + text(5) + " " + items[6], text(40), "", "of"]
            index = decontamination.ItemIndex(list(range(len(items))), items, 3, 0.6)
            got = {(r[0], r[1]): r[2] for r in decontamination.findings(list(range(len(docs))), docs, index, 0.6)}
            want = {}
            for d, t in enumerate(docs):
                for k, x in enumerate(items):
                    if x:
                        v = brute_coverage(t.split(), x.split(), min(3, len(x.split()))) / len(x.split())
                        if v >= 0.6:
                            want[d, k] = v
            assert got == pytest.approx(want)


def test_a_stem_of_many_items_is_cheap():
    import time

    stem = "what is the best answer to the question below"
    items = [f"{stem} " + " ".join(f"q{k}w{j}" for j in range(20)) for k in range(3000)]
    index = decontamination.ItemIndex(list(range(3000)), items, 4, 0.5)
    doc = " ".join([stem] * 100 + items[7].split()[4:] + ["end"] * 400)
    began = time.time()
    found = decontamination.findings([1], [doc], index, 0.5)
    assert time.time() - began < 0.5
    assert [r[1] for r in found] == [7] and found[0][2] == 1.0


def test_reordered_passage_is_covered():
    item = " ".join(f"w{k}" for k in range(40))
    parts = [" ".join(f"w{k}" for k in range(a, a + 10)) for a in (20, 0, 30, 10)]
    index = decontamination.ItemIndex([1, 2, 3], [item, "", "a b"], 4, 0.5)
    found = decontamination.findings([5, 6, 7], ["noise " + " noise ".join(parts), "w1 w2 other text", "so a b it is"], index, 0.5)
    assert [(r[0], r[1]) for r in found] == [(7, 3), (5, 1)] or [(r[0], r[1]) for r in found] == [(5, 1), (7, 3)]
    assert {r[1]: r[2] for r in found} == {1: 1.0, 3: 1.0} and {r[1]: r[3] for r in found}[1] == 4


def best_cost(positions, penalty, length, open_cost):
    pos, extra = [0, *positions], [0, *penalty]
    cost = [0.0] + [math.inf] * (len(pos) - 1)
    for j in range(1, len(pos)):
        for i in range(j):
            n = pos[j] - pos[i]
            if n <= length:
                pad = 0 if n & (n - 1) == 0 else length - n
                cost[j] = min(cost[j], cost[i] + pad + open_cost + extra[j])
    return cost[-1]


def windows_cost(ends, extra, length, open_cost):
    got, at = 0.0, 0
    for e in ends:
        n = e - at
        assert 0 < n <= length
        got += (0 if n & (n - 1) == 0 else length - n) + open_cost + extra[e]
        at = e
    return got


def test_cuts_are_optimal_over_the_whole_stream():
    for _ in range(60):
        positions = np.cumsum([rng.randint(1, 20) for _ in range(rng.randint(1, 120))])
        penalty = np.array([rng.choice([0.0, 1.0, 5.0]) for _ in positions])
        cutter, ends, at = packing.Cutter(64, 3.0), [], 0
        while at < len(positions):  # boundaries arrive in batches; settled windows are given at once
            n = rng.randint(1, 15)
            cutter.push(positions[at : at + n], penalty[at : at + n])
            at += n
            if at < len(positions):
                ends += cutter.settled(False)
        ends += cutter.settled(True)
        extra = dict(zip(positions.tolist(), penalty.tolist(), strict=True))
        assert ends[-1] == positions[-1]
        assert windows_cost(ends, extra, 64, 3.0) == pytest.approx(best_cost(positions.tolist(), penalty.tolist(), 64, 3.0))


def test_packing_does_not_depend_on_batches():
    g = np.random.default_rng(4)
    sizes = [1, 1, 700, 3, 40, 900, 2, 1] + g.integers(1, 60, 60).tolist()
    ids = g.integers(0, 50, sum(sizes)).astype("<u4")
    ends = np.cumsum(sizes)
    sentence = np.arange(50) % 17 == 0
    ids[: 700] = 1  # no sentence ends for a long time
    seen = []
    for step in (1, 7, 1000):
        packer, out = packing.Packer(sentence, 64, 16, 3.0, 5), []
        for k in range(0, len(sizes), step):
            part = ends[k : k + step]
            base = part[0] - sizes[k]
            out.append(packer.add(ids[base : part[-1]], part - base, np.arange(k, k + len(part)), np.zeros(len(part), dtype=bool)))
        out.append(packer.place(True))
        seen.append([np.concatenate(c).tolist() for c in zip(*[o for o in out if o], strict=True)])
    assert seen[0] == seen[1] == seen[2]
    doc, _, start, length, crc, total, sequence, offset = seen[0]
    assert sum(length) == len(ids) and max(o + n for o, n in zip(offset, length, strict=True)) <= 64
    import zlib

    for k, a, n, c, t in zip(doc, start, length, crc, total, strict=True):
        base = ends[k] - sizes[k]
        assert t == sizes[k] and c == zlib.crc32(ids[base + a : base + a + n].tobytes())
    filled = {}
    for q, o, n in zip(sequence, offset, length, strict=True):
        assert filled.get(q, 0) == o
        filled[q] = o + n


def test_word_cache_gives_the_library_s_ids():
    import pyarrow as pa

    how = packing.public_tokenizer()
    tok = packing.WordIds(**how)
    odd = ["", "It's THE 42.1 ééè $$$\n!!", "a<|endoftext|>b", "ΑΣ Σας", "naïve café", "don't they'll", "\x1c\x1d x", " nb\u200bsp\u00a0y", "ﬁ ½ ² ß İ", "日本語 テスト", "''s ''ll 's'", "ǅ ȺȾ", "e\u0301"]
    texts = odd + [text(50) for _ in range(20)]

    def check(some):
        ids, ends = tok.encode(pa.array(some, pa.string()))
        for t, a, b in zip(some, np.append(0, ends), ends, strict=False):
            assert ids[a:b].tolist() == [*tok.tok.encode(t, add_special_tokens=False).ids, 2], t

    for _ in range(2):
        check(texts)
    packing.CACHE, old = 5, packing.CACHE  # the cache turns over
    for t in texts:
        check([t])
    packing.CACHE = old


def test_window_minima():
    for n in (1, 5, 40):
        h = np.array([rng.randint(0, 9) for _ in range(n)], dtype=np.uint64)
        for size in (1, 2, 3, 7, 31):
            want = {max(range(k, k + size), key=lambda i: (-int(h[i]), i)) for k in range(n - size + 1)}
            assert set(suffix_dedup.window_minima(h, size).tolist()) == want


def test_weighted_samples_collide_as_often_as_the_sets_are_similar():
    s = near_dup.Sampler(400, 1)
    h = kernel.mix(np.arange(1, 61, dtype=np.uint64))
    a, b = np.arange(0, 40), np.arange(15, 60)
    wa, wb = np.linspace(1, 3, 60)[a], np.linspace(1, 3, 60)[b] * np.where(b % 2 == 0, 1.0, 2.0)
    _, k = s.sample(np.concatenate((np.zeros(40, int), np.ones(45, int))), np.concatenate((h[a], h[b])), np.concatenate((wa, wb)), 2)
    both = {i: [0.0, 0.0] for i in range(60)}
    for i, w in zip(a, wa, strict=True):
        both[i][0] = w
    for i, w in zip(b, wb, strict=True):
        both[i][1] = w
    want = sum(min(x) for x in both.values()) / sum(max(x) for x in both.values())
    assert abs((k[0] == k[1]).mean() - want) < 0.08


def test_weighted_jaccard_agrees_with_sets():
    idf = np.ones(near_dup.WIDTH, dtype=np.float32)
    a = " ".join(f"w{k}" for k in range(60))
    b = " ".join(f"w{k}" if k != 30 else "new" for k in range(60))
    sa, sb = ({tuple(t.split()[i : i + 5]) for i in range(56)} for t in (a, b))
    got = near_dup.similarity([a, a, "", "x y"], [b, a, "", "x y"], idf)
    assert got[0] == pytest.approx(len(sa & sb) / len(sa | sb), abs=1e-5) and got[1] == pytest.approx(1) and got[2] == 0 and got[3] == pytest.approx(1)


def test_chain_marginals_agree_with_enumeration():
    f = toxicity.ChainField()
    g = np.random.default_rng(1)
    f.e, f.trans, f.bias = g.normal(size=1 << toxicity.BITS), g.normal(size=(2, 2)), 0.3
    t = toxicity.Tokens(["one two three four\nfive six", "", "seven"])
    p, counts = f.marginals(t, True)
    score = f.e[t.f].sum(1) + f.bias
    at, want_counts = 0, np.zeros((2, 2))
    for n in (4, 2, 1):
        z, m, c = 0.0, np.zeros(n), np.zeros((2, 2))
        for y in itertools.product((0, 1), repeat=n):
            w = math.exp(sum(score[at + k] for k in range(n) if y[k]) + sum(f.trans[y[k], y[k + 1]] for k in range(n - 1)))
            z += w
            m += w * np.array(y)
            for k in range(n - 1):
                c[y[k], y[k + 1]] += w
        assert np.allclose(p[at : at + n], m / z, atol=1e-4)
        want_counts += c / z
        at += n
    assert np.allclose(counts, want_counts, atol=1e-4)


def test_marginals_cross_segments(monkeypatch):
    g = np.random.default_rng(2)
    f = toxicity.ChainField()
    f.e, f.trans, f.bias = g.normal(size=1 << toxicity.BITS), 2 * g.normal(size=(2, 2)), 0.1
    texts = [" ".join(f"w{g.integers(900)}" for _ in range(n)) for n in (1, 2, 3, 7, 300, 64, 65, 128, 129)] + ["a b\nc d e f g h\ni", ""]
    monkeypatch.setattr(toxicity, "SEGMENT", 1000)
    t = toxicity.Tokens(texts)
    want = f.marginals(t, True)
    for size in (1, 2, 3, 5, 64):
        monkeypatch.setattr(toxicity, "SEGMENT", size)
        p, counts = f.marginals(toxicity.Tokens(texts), True)
        assert np.allclose(p, want[0], atol=1e-4), size
        assert np.allclose(counts, want[1], atol=1e-2), size


def test_toxic_words_are_learned_with_offsets():
    texts = [text(20) + (" you scumbag été " if k % 3 == 0 else " you friend été ") + text(10) for k in range(90)]
    y = np.array([k % 3 == 0 for k in range(90)], dtype=float)
    f = toxicity.fit_from_texts(texts, y)
    s, spans = f.score([f"Señor {text(5)} scumbag, {text(3)}", text(30), "", "x"])
    assert s[0] > 0.5 > 0.3 > max(s[1:])
    assert len(spans[0]) == 1
    probe = "Señor alpha scumbag, beta"
    _, spans = f.score([probe])
    assert probe[spans[0][0]["start"] : spans[0][0]["end"]] == "scumbag"
    assert toxicity.fit_from_texts([], np.zeros(0)).score(["a"])[0][0] < 0.01


def test_attention_finds_the_bad_passage():
    good = [text(200) for _ in range(60)]
    bad = [text(130) + "\n" + "SPAM!! " * 60 for _ in range(60)]
    x, row, y = [], [], []
    for k, t in enumerate(good + bad):
        p, _ = quality.passages([t])
        x.append(p)
        row += [k] * len(p)
        y.append(float(k < 60))
    m = quality.AttentionBags().fit(np.concatenate(x).astype(float), np.array(row), np.array(y), steps=200)
    s = m.score([text(150), text(100) + "\n" + "SPAM!! " * 50, ""])
    assert s[0] > 0.8 > 0.3 > s[1] and 0 <= s[2] <= 1
    assert all(abs(a.sum() - 1) < 1e-9 for a in m.attention([text(300), "", "a"]))


def bags_of(n, seed=9):
    g = np.random.default_rng(seed)
    size = g.integers(1, 6, n)
    row = np.repeat(np.arange(n), size)
    return g.normal(size=(len(row), quality.N_FEATURES)), row, (g.random(n) < 0.5).astype(float)


def test_attention_agrees_with_loops_and_differences():
    x, row, y = bags_of(7)
    m = quality.AttentionBags(hidden=5, gates=3)
    p = m.p
    out = []
    for k in range(7):  # forward pass bag by bag
        h = [np.tanh(np.clip(v, -8, 8) @ p["W"] + p["b"]) for v in x[row == k]]
        e = np.array([p["w"] @ (np.tanh(p["V"].T @ v) / (1 + np.exp(-(p["U"].T @ v)))) for v in h])
        a = np.exp(e) / np.exp(e).sum()
        out.append(1 / (1 + np.exp(-(p["v"] @ sum(w * v for w, v in zip(a, h, strict=True)) + p["c"][0]))))
    assert np.allclose(m.forward(x, row)[-1], out)

    def loss():
        s = m.forward(x, row)[-1]
        return -(y * np.log(s) + (1 - y) * np.log(1 - s)).mean()

    grad, g = m.gradient(x, row, y), np.random.default_rng(1)
    for name, v in p.items():
        for _ in range(4):
            at = tuple(g.integers(0, n) for n in v.shape)
            old = v[at]
            v[at] = old + 1e-5
            up = loss()
            v[at] = old - 1e-5
            down = loss()
            v[at] = old
            assert grad[name][at] == pytest.approx((up - down) / 2e-5, abs=1e-7, rel=1e-4), name


def test_tables_follow_the_restaurant_s_law():
    """Seating from table to table against seating customer by customer."""
    g = np.random.default_rng(0)
    for c, m, d in ((3, 1.0, 0.0), (12, 0.7, 0.5), (200, 0.05, 0.3), (40, 5.0, 0.8)):
        got = language_model.seat(np.full(20_000, c), np.full(20_000, m), d, g)
        t = np.ones(20_000)
        for i in range(1, c):
            t += g.random(20_000) < m / (m + i - d * t)
        assert abs(got.mean() - t.mean()) < 0.03 * t.mean() + 0.02 and abs(got.std() - t.std()) < 0.05 * t.std() + 0.02
    t = language_model.seat(np.array([0, 1, 1, 5, 10**6]), np.full(5, 0.5), 0.5, g)
    assert t.tolist()[:3] == [0, 1, 1] and (t[3:] >= 1).all() and t[4] <= 10**6


def corpus_of(n, n_words, seed=1):
    g = np.random.default_rng(seed)
    word = np.minimum(g.zipf(1.5, n), n_words) - 1
    context = np.append(0, (1 + word[:-1] % 26) * language_model.BUCKETS + word[:-1] % 37)
    key, c = np.unique(word << 16 | context, return_counts=True)
    return language_model.Seating(key >> 16, key & 0xFFFF, c, n_words), np.bincount(context, minlength=language_model.CONTEXTS).astype(float)


def test_predictive_probabilities_sum_to_one():
    seats, by_context = corpus_of(5000, 60)
    totals = None
    for k in range(4):
        totals = language_model.Totals.of(seats.sums(), by_context, totals, k)
        for context in (0, 1 * language_model.BUCKETS, 5 * language_model.BUCKETS + 4, 63 * language_model.BUCKETS + 1):  # the last one wasn't seen
            word = np.append(np.arange(60), -1)
            p = seats.probability(totals, seats.located(word, np.full(61, context)))
            known = np.append(seats.c2 > 0, True)
            assert (p > 0).all() and abs(p[known].sum() - 1) < 1e-9
        seats.sweep(totals, np.random.default_rng(k))
    assert (seats.t <= seats.c).all() and (seats.t1 <= seats.c1).all() and (seats.t2 <= seats.c2).all() and (seats.t2[seats.c2 > 0] >= 1).all()


def test_scores_know_word_order():
    """A text whose words follow one another as in training is likelier than the same words shuffled."""
    seats, by_context = corpus_of(40_000, 50, 3)
    totals = None
    for k in range(4):
        totals = language_model.Totals.of(seats.sums(), by_context, totals, k)
        seats.sweep(totals, np.random.default_rng(k))
    assert all(0 < d < 1 for d in totals.discount) and all(a > 0 for a in totals.strength)


@pytest.mark.parametrize(
    ("source", "want"),
    [
        (None, ""), ("", ""), ("<html><body></body></html>", ""), ("plain", "plain"),
        ("<p>a < b &amp; c&nbsp;d</p>", "a < b & c d"),
        ("<body><nav><a href=x>Home</a></nav><article><h1>T</h1><p>One <b>two</b>,<br>three.<p>Four</article><footer>f, g.</footer>", "T One two, three. Four"),
        ("<div class='sidebar'><p>Side, side.</p></div><main><p>Body text, really.</p><form><p>Name:</p></form><div id='comments'><p>Nice, nice.</p></div></main>", "Body text, really."),
        ("<script>var a='<p>no</p>'</script><style>p{}</style><article><p>yes.</p></article><p>open <a hre", "yes."),
    ],
)
def test_main_text(source, want):
    assert html_extraction.main_text(source) == want


PAGE = """<html lang="en"><body><div><ul><li><a href="/a">Home page</a></li><li><a href="/b">About us</a></li></ul></div><div>A short word beside it.</div>
<div><h1>The title</h1>{body}</div><div>&copy; somebody, all of it.</div></body></html>"""
BODY = "".join(f"<p>{'Some words of prose, and more of them, stand here. ' * n}</p>" for n in (3, 1, 5, 2, 4))


def test_path_ratios_agree_with_counting():
    page = html_extraction.read_page(PAGE.format(body=BODY))
    chars, marks = html_extraction.path_ratios(page.blocks)
    for path in {b.owner.path for b in page.blocks}:
        own = [b for b in page.blocks if b.owner.path == path]
        links = path.endswith("li")
        assert chars[path] == pytest.approx(0 if links else sum(len(b.text) for b in own) / len(own))
        assert marks[path] == pytest.approx(0 if links else sum(b.text.count(c) for b in own for c in ".,;:!?") / len(own))


def test_path_scores_decide_without_names(monkeypatch):
    """No class, role or sectioning element on the page: only the ratios tell article and surroundings apart."""
    want = "The title " + " ".join(("Some words of prose, and more of them, stand here. " * n).strip() for n in (3, 1, 5, 2, 4))
    assert html_extraction.main_text(PAGE.format(body=BODY)) == want
    monkeypatch.setattr(html_extraction, "path_scores", lambda blocks: {b.owner.path: 1.0 for b in blocks})
    assert html_extraction.main_text(PAGE.format(body=BODY)) != want  # without scores the surroundings stay


def test_names_are_priors_only():
    aside = "<aside><p>One, two.</p></aside>"
    assert html_extraction.main_text(f"<body>{aside}<div>{BODY}</div></body>").startswith("Some words")
    assert html_extraction.main_text(aside) == "One, two."  # nothing else to prefer
