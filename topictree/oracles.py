"""DuckDB SQL of the workloads: the same numbers, written as set queries of their own."""

from __future__ import annotations

K, R = 100, 6

FOLD = "('0x' || substr(md5(CAST({0} AS VARCHAR)), 1, 7))::BIGINT % {1}"
UP = "unnest(list_concat(['/'], list_transform(range(2, len(string_split({0}, '/')) + 1), lambda i: array_to_string(string_split({0}, '/')[1:i], '/'))))"
LABELLED = "documents JOIN labels USING (doc_id)"
TONE = "'/' || lang || CASE WHEN toxic = 1 THEN '/toxic' ELSE '/civil' END"


def corpus(rows: str = LABELLED, node: str = TONE, key: str = "doc_id", text: str = "text") -> str:
    """docs, tok, bag: documents with node and part, and their bags."""
    return f"""docs AS (SELECT {key} AS doc_id, {text} AS text, {node} AS node, {FOLD.format(key, 3)} AS part FROM {rows}),
tok AS (SELECT doc_id, unnest(regexp_extract_all(lower(coalesce(text, '')), '\\p{{L}}+')) AS term FROM docs),
bag AS (SELECT doc_id, term, count(*) AS n, CAST(sum(count(*)) OVER (PARTITION BY doc_id) AS BIGINT) AS len FROM tok GROUP BY doc_id, term)"""


def counters(where: str = "part = 0", labels: str = "SELECT doc_id, node FROM docs") -> str:
    """lab, up, freq, totals of the documents that ``where`` selects."""
    return f"""lab AS (SELECT l.doc_id, l.node FROM ({labels}) l JOIN docs d USING (doc_id) WHERE {where}),
up AS (SELECT DISTINCT doc_id, node FROM (SELECT doc_id, {UP.format("node")} AS node FROM lab)),
freq AS (SELECT node, term, count(*) AS smc, CAST(sum(n) AS BIGINT) AS snc, sum(n / len) AS sf1, sum((n / len) * (n / len)) AS sf2 FROM bag JOIN up USING (doc_id) GROUP BY node, term),
totals AS (SELECT u.node, u.docs, coalesce(f.tokens, 0)::BIGINT AS tokens, coalesce(f.lexicon, 0)::BIGINT AS lexicon
  FROM (SELECT node, count(*) AS docs FROM up GROUP BY node) u LEFT JOIN (SELECT node, sum(snc) AS tokens, count(*) AS lexicon FROM freq GROUP BY node) f USING (node)),
kids AS (SELECT *, CASE WHEN regexp_replace(node, '/[^/]*$', '') = '' THEN '/' ELSE regexp_replace(node, '/[^/]*$', '') END AS parent FROM totals WHERE node <> '/'),
fam AS (SELECT parent, count(*) AS k, sum(docs) AS all_docs FROM kids GROUP BY parent),
cell AS (SELECT kids.parent, freq.node, freq.term, smc, snc, sf1, sf2, docs, fam.k, fam.all_docs FROM freq JOIN kids USING (node) JOIN fam USING (parent))"""


def scores(min_docs: int = 1, fi: str | None = None) -> str:
    if fi is None:
        fi = """SELECT parent, term, round(CASE WHEN within <= 1e-12 * scale THEN 0.0 ELSE (k * m2 - m1 * m1) / within END, 9) AS fi FROM (
  SELECT parent, term, any_value(k) AS k, sum((sf1 / docs) * (sf1 / docs)) AS m2, sum(sf1 / docs) AS m1, sum(greatest(0, sf2 / docs - (sf1 / docs) * (sf1 / docs))) AS within, sum(sf2 / docs) AS scale, sum(smc) AS m
  FROM cell GROUP BY parent, term) WHERE m >= """ + str(min_docs)
    return f"""scored AS ({fi}),
scores AS (SELECT parent, term, fi, row_number() OVER (PARTITION BY parent ORDER BY fi DESC, term) AS rank FROM scored)"""


def evidence(k: str = f"rank <= {K}", test: str = "part = 2", lexicon: str = "lexicon", prior: str = "ln(docs / sum(docs) OVER (PARTITION BY parent))", alpha: float = 1.0) -> str:
    """edges (doc_id, parent, child, logp) of the test documents at all internal nodes."""
    return f"""feats AS (SELECT parent, term FROM scores WHERE {k}),
fcell AS (SELECT cell.parent, cell.node, cell.term, smc, snc FROM cell JOIN feats USING (parent, term)),
fsize AS (SELECT parent, count(*) AS features FROM feats GROUP BY parent),
fmass AS (SELECT node, sum(snc) AS kept FROM fcell GROUP BY node),
const AS (SELECT kids.parent, kids.node, docs, {prior} AS lnprior, ln(greatest(tokens + {alpha} * ({lexicon}), 1e-300)) AS lnmass FROM kids LEFT JOIN fsize USING (parent)),
test AS (SELECT doc_id FROM docs WHERE {test}),
tbag AS (SELECT bag.* FROM bag JOIN test USING (doc_id)),
seen AS (SELECT doc_id, parent, sum(n) AS n, count(*) AS kinds FROM tbag JOIN feats USING (term) GROUP BY doc_id, parent),
listed AS (SELECT doc_id, parent, node, sum(n * ln(({alpha} + snc) / greatest({alpha}, 1e-300))) AS v FROM tbag JOIN fcell USING (term) GROUP BY doc_id, parent, node),
s AS (SELECT test.doc_id, const.parent, const.node AS child, lnprior - coalesce(seen.n, 0) * (lnmass - ln(greatest({alpha}, 1e-300))) + coalesce(listed.v, 0) AS s
  FROM test CROSS JOIN const LEFT JOIN seen ON seen.doc_id = test.doc_id AND seen.parent = const.parent LEFT JOIN listed ON listed.doc_id = test.doc_id AND listed.node = const.node),
edges AS (SELECT doc_id, parent, child, s - m - ln(sum(exp(s - m)) OVER (PARTITION BY doc_id, parent)) AS logp FROM (SELECT *, max(s) OVER (PARTITION BY doc_id, parent) AS m FROM s))"""


LEAF = f"""paths AS (SELECT leaf, node FROM (SELECT node AS leaf, {UP.format("node")} AS node FROM kids WHERE node NOT IN (SELECT parent FROM kids)) WHERE node <> '/'),
leafs AS (SELECT doc_id, leaf, sum(logp) AS logp FROM edges JOIN paths ON paths.node = edges.child GROUP BY doc_id, leaf),
best AS (SELECT doc_id, leaf, logp FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY round(logp, 9) DESC, leaf) AS rank FROM leafs) WHERE rank = 1),
judged AS (SELECT docs.doc_id, docs.node AS truth, best.leaf AS judged FROM docs LEFT JOIN best USING (doc_id) WHERE part = 2)"""

CONFUSION = "SELECT truth, judged, docs, round(100 * docs / sum(docs) OVER (PARTITION BY truth), 6) AS row_pct FROM (SELECT truth, judged, count(*) AS docs FROM judged GROUP BY truth, judged)"
RECALL = "round(avg(CASE WHEN truth = judged THEN 1.0 ELSE 0.0 END), 6) AS value, count(*) AS n FROM judged"


def steps(*parts: str) -> str:
    return "WITH " + ",\n".join(parts) + "\n"


CURVE = f"""path AS (SELECT doc_id, truth, CASE WHEN regexp_replace(truth, '/[^/]*$', '') = '' THEN '/' ELSE regexp_replace(truth, '/[^/]*$', '') END AS parent FROM (SELECT doc_id, {UP.format("node")} AS truth FROM docs WHERE part = 1) WHERE truth <> '/'),
const AS (SELECT parent, node, ln(docs / sum(docs) OVER (PARTITION BY parent)) AS lnprior, ln(greatest(tokens + lexicon, 1)) AS lnmass FROM kids),
walk AS (SELECT path.doc_id, path.parent, path.truth, scores.rank, const.node, lnprior, n * (ln(1 + coalesce(cell.snc, 0)) - lnmass) AS step
  FROM path JOIN bag USING (doc_id) JOIN scores ON scores.parent = path.parent AND scores.term = bag.term JOIN const ON const.parent = path.parent LEFT JOIN cell ON cell.node = const.node AND cell.term = bag.term),
run AS (SELECT doc_id, parent, truth, rank, node, lnprior + sum(step) OVER (PARTITION BY doc_id, parent, node ORDER BY rank) AS s FROM walk
  UNION ALL SELECT doc_id, path.parent, truth, 0, node, lnprior FROM path JOIN const USING (parent)),
state AS (SELECT doc_id, parent, rank, CASE WHEN own IS NULL OR other > own + 1e-9 * abs(own) THEN 1 ELSE 0 END AS wrong FROM (
  SELECT doc_id, parent, rank, max(CASE WHEN node = truth THEN s END) AS own, max(CASE WHEN node <> truth THEN s END) AS other FROM run GROUP BY doc_id, parent, rank)),
delta AS (SELECT parent, rank AS k, sum(d) AS d, count(*) FILTER (rank = 0) AS docs FROM (SELECT *, wrong - lag(wrong, 1, 0) OVER (PARTITION BY doc_id, parent ORDER BY rank) AS d FROM state) GROUP BY parent, rank HAVING sum(d) <> 0 OR rank = 0),
curve AS (SELECT parent, k, CAST(sum(d) OVER w AS BIGINT) AS errors, CAST(sum(docs) OVER w AS BIGINT) AS held_out FROM delta WINDOW w AS (PARTITION BY parent ORDER BY k)),
cut AS (SELECT parent, arg_min(k, (errors, k)) AS k_star, min(errors) AS errors FROM curve GROUP BY parent)"""

FREQ_OUT = "SELECT node, term, smc, snc, round(sf1, 9) AS sf1, round(sf2, 9) AS sf2 FROM freq"
PARTS = "row_number() OVER (PARTITION BY {0} ORDER BY {1}) AS pos"


def recall_of(name: str, column: str, **how) -> str:
    """One row of a comparison as a query of its own."""
    return f"SELECT '{name}' AS {column}, * FROM ({steps(corpus(), counters(), scores(), evidence(**how), LEAF)} SELECT {RECALL})"


def digest(sets: str, n: int, text: str) -> str:
    return f"""{steps(text, f"pick AS ({sets})", counters("TRUE", "SELECT doc_id, '/' || set_id AS node FROM pick"), scores(2),
        "home AS (SELECT term, arg_max(node, (mean, node)) AS node FROM (SELECT node, term, round(sf1 / docs, 12) AS mean FROM cell) GROUP BY term)")}
SELECT set_id, pos, term, fi FROM (SELECT substr(node, 2) AS set_id, row_number() OVER (PARTITION BY node ORDER BY rank) AS pos, term, round(fi, 6) AS fi FROM scores JOIN home USING (term) WHERE fi > 0) WHERE pos <= {n}"""


ALL_DOCS = corpus("documents", "'/'")
_p = "CASE WHEN {j} > 0 THEN {j} / n * ln({j} * n / ({p} * {q})) ELSE 0.0 END"
MI = f"""SELECT parent, term, round(v + CASE WHEN n > seen THEN (n - seen) / n * ln(n / (n - m)) ELSE 0.0 END, 9) AS fi FROM (
  SELECT parent, term, any_value(n) AS n, any_value(m) AS m, sum(docs) AS seen, sum({_p.format(j="smc", p="m", q="docs")} + {_p.format(j="(docs - smc)", p="(n - m)", q="docs")}) AS v
  FROM (SELECT parent, term, smc, docs, all_docs AS n, sum(smc) OVER (PARTITION BY parent, term) AS m FROM cell) GROUP BY parent, term)"""
CHI2 = """SELECT parent, term, round(v + CASE WHEN n > seen AND n > m THEN m * (n - seen) / n + (m * (n - seen) / n) ^ 2 / ((n - m) * (n - seen) / n) ELSE 0.0 END, 9) AS fi FROM (
  SELECT parent, term, any_value(n) AS n, any_value(m) AS m, sum(docs) AS seen, sum((smc - m * docs / n) ^ 2 / (m * docs / n) + CASE WHEN n > m THEN (docs - smc - (n - m) * docs / n) ^ 2 / ((n - m) * docs / n) ELSE 0.0 END) AS v
  FROM (SELECT parent, term, smc, docs, all_docs AS n, sum(smc) OVER (PARTITION BY parent, term) AS m FROM cell) GROUP BY parent, term)"""

BASE = steps(corpus(), counters(), scores())
RUN = steps(corpus(), counters(), scores(), evidence(), LEAF)
MANY = "SELECT doc_id, unnest(list_filter(['/' || lang, CASE WHEN quality = 0 THEN '/junk' END, CASE WHEN toxic = 1 THEN '/toxic' END], lambda x: x IS NOT NULL)) AS node FROM documents JOIN labels USING (doc_id)"
MULTI = steps(corpus(node="'/'"), f"lab_all AS ({MANY})", counters("part = 0", "SELECT * FROM lab_all"), scores(), evidence()) + f""", truth AS (SELECT lab_all.* FROM lab_all JOIN test USING (doc_id)),
ranked AS (SELECT doc_id, child AS node, row_number() OVER (PARTITION BY doc_id ORDER BY round(logp, 9) DESC, child) AS rank FROM edges),
pr AS (SELECT k, count(*) AS returned, count(truth.node) AS hits, any_value(all_true) AS true_labels, count(truth.node) / count(*) AS precision, count(truth.node) / any_value(all_true) AS recall
  FROM ranked JOIN (SELECT CAST(range AS INTEGER) AS k FROM range(1, 7)) ON rank <= k LEFT JOIN truth ON truth.doc_id = ranked.doc_id AND truth.node = ranked.node CROSS JOIN (SELECT count(*) AS all_true FROM truth) GROUP BY k)
"""
ARRIVE = f"SELECT d.doc_id, {TONE} AS leaf, {FOLD.format('d.doc_id', 3)} AS part, ts, user_id FROM documents d JOIN labels USING (doc_id) JOIN events ON event_id = d.doc_id"
PROFILE = """prof AS (SELECT user_id, node, n / size AS weight FROM (SELECT user_id, node, count(*) AS n FROM (SELECT user_id, {up} AS node FROM hist) WHERE node <> '/' GROUP BY user_id, node) JOIN (SELECT user_id, count(*) AS size FROM hist GROUP BY user_id) USING (user_id))""".format(up=UP.format("leaf"))
LINES = "(SELECT l_orderkey, string_agg(p_name, ' ') AS text FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey)"
PERIODS = corpus(f"{LINES} x", "'/'", key="l_orderkey")
PAGES = r"(SELECT page_id, html, regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g') AS text FROM pages)"
MOVED = "CASE WHEN node = '/en/toxic' THEN '/de/civil/toxic' ELSE node END"

ORACLES: dict[str, str] = {
    "w_bag": f"{steps(corpus())} SELECT doc_id, term, n, len, round(n / len, 9) AS frac FROM bag",
    "w_doc_length": "SELECT doc_id, CAST(len(regexp_extract_all(lower(coalesce(text, '')), '\\p{L}+')) AS BIGINT) AS len FROM documents JOIN labels USING (doc_id)",
    "w_class_totals": f"{steps(corpus(), counters('TRUE'))} SELECT * FROM totals",
    "w_frequency_table": f"{steps(corpus(), counters('TRUE'))} {FREQ_OUT}",
    "w_discriminants_top": f"{BASE} SELECT parent, term, round(fi, 6) AS fi, rank FROM scores WHERE rank <= 20",
    "w_discriminants_source": f"{steps(corpus('documents', "'/' || lang || '/' || source"), counters(), scores(3))} SELECT parent, term, round(fi, 6) AS fi, rank FROM scores WHERE rank <= 10",
    "w_features_mi": f"{steps(corpus(), counters(), scores(fi=MI))} SELECT parent, term, round(fi, 6) AS fi FROM scores WHERE rank <= 20",
    "w_features_chi2": f"{steps(corpus(), counters(), scores(fi=CHI2))} SELECT parent, term, round(fi, 6) AS fi FROM scores WHERE rank <= 20",
    "w_features_freq": f"{steps(corpus(), counters(), scores(fi='SELECT parent, term, CAST(sum(snc) AS DOUBLE) AS fi FROM cell GROUP BY parent, term'))} SELECT parent, term, fi FROM scores WHERE rank <= 20",
    "w_node_model": f"{BASE} SELECT parent, term, node AS child, smc, snc FROM cell JOIN scores USING (parent, term) WHERE rank <= {K}",
    "w_noise_terms": f"{BASE} SELECT parent, count(*) AS noise FROM scores WHERE rank > {K} GROUP BY parent",
    "w_model_size": f"{BASE} SELECT parent, count(*) AS cells, count(DISTINCT term) AS features FROM cell JOIN scores USING (parent, term) WHERE rank <= {K} GROUP BY parent",
    "w_cutoff_curve": f"{steps(corpus(), counters(), scores(), CURVE)} SELECT * FROM curve",
    "w_best_cutoff": f"{steps(corpus(), counters(), scores(), CURVE)} SELECT * FROM cut",
    "w_best_cutoff_one_se": f"""{steps(corpus(), counters(), scores(), CURVE)}, least AS (SELECT parent, min(errors) AS l FROM curve GROUP BY parent), pick AS (
  SELECT parent, min(k) AS k_star, arg_min(errors, k) AS errors FROM curve JOIN least USING (parent) WHERE errors <= l + sqrt(l * (1 - l / held_out)) GROUP BY parent)
SELECT parent, k_star, errors, terms, round(k_star / terms, 6) AS share FROM pick JOIN (SELECT parent, count(*) AS terms FROM scores GROUP BY parent) USING (parent)""",
    "w_cutoff_naive": f"{steps(corpus(), counters(), scores(), CURVE)} SELECT parent, g.k, arg_max(errors, curve.k) AS errors, max(held_out) AS held_out FROM curve JOIN (SELECT unnest([0, 10, 100, 1000])::BIGINT AS k) g ON curve.k <= g.k GROUP BY parent, g.k",
    "w_posterior_root": f"{RUN} SELECT doc_id, child, round(logp, 5) AS logp FROM edges WHERE parent = '/'",
    "w_posterior_per_child_layout": f"{RUN} SELECT doc_id, child, round(logp, 5) AS logp FROM edges WHERE parent = '/'",
    "w_best_leaf": f"{RUN} SELECT doc_id, leaf, round(logp, 5) AS logp FROM best",
    "w_confusion_tree": f"{RUN} {CONFUSION}",
    "w_level_errors": f"{RUN} SELECT CASE WHEN string_split(truth, '/')[2] = string_split(judged, '/')[2] THEN 2 ELSE 1 END AS depth, count(*) AS docs FROM judged WHERE truth <> judged GROUP BY 1",
    "w_all_terms": recall_of("micro_recall", "name", k="TRUE"),
    "w_estimators": " UNION ALL ".join(recall_of(n, "model", **h) for n, h in (("laplace", {}), ("maximum_likelihood", {"alpha": 0.0}), ("additive_0.1", {"alpha": 0.1}), ("parent_lexicon", {"lexicon": "(SELECT any_value(t.lexicon) FROM totals t WHERE t.node = kids.parent)"}), ("uniform_prior", {"prior": "0.0"})))
    + f" UNION ALL {recall_of('feature_lexicon', 'model').replace('FROM kids LEFT JOIN fsize USING (parent)', 'FROM (SELECT kids.parent, kids.node, docs, coalesce(kept, 0) AS tokens, 0 AS lexicon FROM kids LEFT JOIN fmass USING (node)) kids LEFT JOIN fsize USING (parent)').replace('1.0 * (lexicon)', '1.0 * coalesce(features, 0)')}",
    "w_learning_curve": " UNION ALL ".join(f"SELECT {p} AS pct, * FROM ({steps(corpus(), counters(f'part = 0 AND {FOLD.format("(''s'' || l.doc_id)".replace(chr(39) * 2, chr(39)), 100)} < {p}'), scores(), evidence(), LEAF)} SELECT {RECALL})" for p in (10, 20, 40, 60, 80, 100)),
    "w_flat_vs_tree": " UNION ALL ".join(
        f"SELECT '{name}' AS model, * FROM ({steps(corpus(node=node), counters(), scores(), CURVE.replace('const AS', 'cconst AS').replace('JOIN const', 'JOIN cconst').replace('const.', 'cconst.').replace('ccconst', 'cconst'), evidence(k='rank <= (SELECT k_star FROM cut WHERE cut.parent = scores.parent)'), LEAF)} SELECT (SELECT count(*) FROM fcell) AS cells, {RECALL})"
        for name, node in (("tree", TONE), ("flat", "'/' || lang || CASE WHEN toxic = 1 THEN '+toxic' ELSE '+civil' END"))),
    "w_cosine_scores": f"""{steps(corpus(), "wt AS (SELECT doc_id, node, term, (1 + n / max(n) OVER (PARTITION BY doc_id)) AS w FROM bag JOIN docs USING (doc_id) WHERE part = 0)", "mt AS (SELECT term, 1 + log2((SELECT count(DISTINCT node) FROM docs WHERE part = 0) / count(DISTINCT node)) AS idf FROM wt GROUP BY term)",
        "vec AS (SELECT node, term, sum(w * idf) AS v FROM wt JOIN mt USING (term) GROUP BY node, term)", "lc AS (SELECT node, sqrt(sum(v * v)) AS lc FROM vec GROUP BY node)", "q AS (SELECT doc_id, term, n FROM bag JOIN docs USING (doc_id) WHERE part = 2)", "ld AS (SELECT doc_id, sqrt(sum(n * n)) AS ld FROM q GROUP BY doc_id)",
        "cosine AS (SELECT doc_id, node, sum(n * v) / (any_value(lc) * any_value(ld)) AS score FROM q JOIN vec USING (term) JOIN lc USING (node) JOIN ld USING (doc_id) GROUP BY doc_id, node)")} SELECT doc_id, node, round(score, 6) AS score FROM cosine""",
    "w_multilabel_pr": f"{MULTI} SELECT k, returned, hits, true_labels, round(precision, 6) AS precision, round(recall, 6) AS recall FROM pr",
    "w_break_even": f"""{MULTI}, g AS (SELECT *, precision - recall AS gap, lag(precision - recall) OVER w AS gap0, lag(precision) OVER w AS p0 FROM pr WINDOW w AS (ORDER BY k))
SELECT 'break_even' AS name, round(p0 + CASE WHEN gap0 = gap THEN 0 ELSE gap0 / (gap0 - gap) END * (precision - p0), 6) AS value FROM g WHERE gap0 >= 0 AND gap <= 0 ORDER BY k LIMIT 1""",
    "w_signature_doc": f"{steps(corpus(), counters())} SELECT * FROM (SELECT doc_id, '/' AS node, row_number() OVER (PARTITION BY doc_id ORDER BY round(theta, 9), term) AS pos, term, round(theta, 6) AS theta FROM (SELECT doc_id, term, (1 + smc) / (2 + docs) AS theta FROM bag JOIN docs d USING (doc_id) JOIN freq USING (term) JOIN totals USING (node) WHERE d.part = 2 AND node = '/')) WHERE pos <= 5".replace("JOIN docs d USING (doc_id) JOIN freq USING (term) JOIN totals USING (node)", "JOIN (SELECT doc_id, part FROM docs) d USING (doc_id) JOIN freq USING (term) JOIN (SELECT node, docs FROM totals) t USING (node)"),
    "w_signature_deviation": f"""{steps(corpus(), counters())} SELECT * FROM (SELECT doc_id, '/en' AS node, row_number() OVER (PARTITION BY doc_id ORDER BY v DESC, term) AS pos, term, round(v, 4) AS theta FROM (
  SELECT doc_id, term, round((n / len - sf1 / docs) / sd, 9) AS v FROM (SELECT doc_id, bag.term, n, len, sf1, docs, sqrt(greatest(sf2 / docs - (sf1 / docs) * (sf1 / docs), 0.0)) AS sd FROM bag JOIN (SELECT doc_id, part FROM docs) d USING (doc_id) JOIN freq USING (term) JOIN (SELECT node, docs FROM totals) t USING (node) WHERE part = 2 AND node = '/en') WHERE sd > 1e-9)) WHERE pos <= 5""",
    "w_signature_path": f"""{steps(corpus(), counters())} SELECT * FROM (SELECT doc_id, node, row_number() OVER (PARTITION BY doc_id, node ORDER BY round(theta, 9), term) AS pos, term, round(theta, 6) AS theta FROM (
  SELECT doc_id, a.node, term, (1 + smc) / (2 + docs) AS theta FROM bag JOIN (SELECT doc_id, {UP.format("node")} AS node FROM docs WHERE part = 2) a USING (doc_id) JOIN freq USING (node, term) JOIN (SELECT node, docs FROM totals) t USING (node))) WHERE pos <= 3""",
    "w_signature_set": f"""{steps(corpus(), counters())} SELECT set_id, '/' AS node, pos, term, round(phi, 6) AS phi, round(theta, 6) AS theta, round(z, 4) AS z FROM (SELECT *, row_number() OVER (PARTITION BY set_id ORDER BY z, term) AS pos FROM (
  SELECT set_id, term, phi, theta, round((theta - phi) * sqrt(size) / sqrt(theta * (1 - theta)), 9) AS z FROM (SELECT set_id, term, hits / size AS phi, size, (1 + smc) / (2 + (SELECT docs FROM totals WHERE node = '/')) AS theta
    FROM (SELECT node AS set_id, term, count(*) AS hits FROM bag JOIN docs USING (doc_id) WHERE part = 2 GROUP BY node, term) JOIN (SELECT node AS set_id, count(*) AS size FROM docs WHERE part = 2 GROUP BY node) USING (set_id) JOIN (SELECT term, smc FROM freq WHERE node = '/') USING (term)))) WHERE pos <= 10""",
    "w_cluster_digest": digest("SELECT doc_id, source AS set_id FROM documents JOIN bag USING (doc_id) WHERE term = 'the'", 5, ALL_DOCS),
    "w_contrast_sets": digest("SELECT doc_id, CASE source WHEN 'src0' THEN 'a' ELSE 'b' END AS set_id FROM documents WHERE source IN ('src0', 'src1')", 10, ALL_DOCS),
    "w_contrast_periods": digest("SELECT o_orderkey AS doc_id, CASE WHEN year(o_orderdate) <= 1996 THEN 'a' ELSE 'b' END AS set_id FROM orders WHERE year(o_orderdate) BETWEEN 1995 AND 1998", 10, PERIODS),
    "w_associations": f"""{BASE}, inside AS (SELECT doc_id FROM docs WHERE node LIKE '/en/%'), rows AS (SELECT DISTINCT doc_id, term FROM bag JOIN inside USING (doc_id) WHERE term IN (SELECT term FROM scores WHERE parent = '/' AND rank <= 100)),
one AS (SELECT term, count(*) AS m FROM rows GROUP BY term), pair AS (SELECT x.term AS a, y.term AS b, count(*) AS docs_ab FROM rows x JOIN rows y ON x.doc_id = y.doc_id AND x.term < y.term GROUP BY 1, 2 HAVING count(*) >= 3),
p AS (SELECT a, b, docs_ab, n, oa.m * ob.m / (n * n) AS p FROM pair JOIN one oa ON oa.term = a JOIN one ob ON ob.term = b CROSS JOIN (SELECT CAST(count(*) AS DOUBLE) AS n FROM inside))
SELECT '/en' AS node, a, b, docs_ab, round(docs_ab / (n * p), 6) AS lift, round(CASE WHEN p < 1 THEN (docs_ab - n * p) / sqrt(n * p * (1 - p)) ELSE 0.0 END, 4) AS z FROM p""",
    "w_topic_paths_for_query": f"{steps(corpus())} SELECT node, count(*) AS docs, CAST(sum(n) AS BIGINT) AS hits, round(count(*) / any_value(every), 6) AS share FROM (SELECT doc_id, sum(n) AS n FROM bag WHERE term IN ('the', 'der') GROUP BY doc_id) JOIN (SELECT doc_id, {UP.format('node')} AS node FROM docs) USING (doc_id) JOIN (SELECT node, count(*) AS every FROM (SELECT {UP.format('node')} AS node FROM docs) GROUP BY node) USING (node) GROUP BY node",
    "w_topic_paths_prefix": f"{steps(corpus())} SELECT node, count(*) AS docs, CAST(sum(n) AS BIGINT) AS hits, round(count(*) / any_value(every), 6) AS share FROM (SELECT doc_id, sum(n) AS n FROM bag WHERE starts_with(term, 'thi') GROUP BY doc_id) JOIN (SELECT doc_id, {UP.format('node')} AS node FROM docs) USING (doc_id) JOIN (SELECT node, count(*) AS every FROM (SELECT {UP.format('node')} AS node FROM docs) GROUP BY node) USING (node) GROUP BY node",
    "w_search_within": f"{steps(corpus())} SELECT doc_id, CAST(sum(n) AS BIGINT) AS hits, round(sum(n / len), 9) AS score FROM bag JOIN (SELECT doc_id FROM docs WHERE node = '/en/toxic') USING (doc_id) WHERE term IN ('the', 'and') GROUP BY doc_id HAVING count(*) = 2",
    "w_search_plus_minus": f"{steps(ALL_DOCS)} SELECT doc_id, n AS hits, round(n / len, 9) AS score FROM bag WHERE term = 'the' AND doc_id NOT IN (SELECT doc_id FROM bag WHERE term IN ('trash', 'idiot'))",
    "w_ingest_then_fold": f"{steps(corpus(), counters('part IN (0, 1)'))} {FREQ_OUT}",
    "w_retract": f"{steps(corpus(), counters())} {FREQ_OUT}",
    "w_relabel": f"{steps(corpus(), counters(labels="SELECT doc_id, CASE WHEN node = '/en/toxic' THEN '/en/civil' ELSE node END AS node FROM docs"))} {FREQ_OUT}",
    "w_regraft": f"{steps(corpus(), counters(labels=f'SELECT doc_id, {MOVED} AS node FROM docs'))} {FREQ_OUT}",
    "w_log_likelihood": f"""{steps(corpus(), counters())} SELECT doc_id, node, round(coalesce(v, 0) - size * ln(tokens + lexicon), 4) AS ll FROM (SELECT doc_id, sum(n) AS size FROM bag JOIN docs USING (doc_id) WHERE part = 2 GROUP BY doc_id) CROSS JOIN totals
LEFT JOIN (SELECT doc_id, freq.node, sum(n * ln(1 + snc)) AS v FROM bag JOIN freq USING (term) GROUP BY doc_id, freq.node) USING (doc_id, node)""",
    "w_web_pages": f"""{steps(corpus(PAGES, "'/' || regexp_extract(html, '<html lang=\"(\\w+)\"', 1)", key='page_id'), counters(), scores(), evidence(), LEAF)} {CONFUSION}""",
    "w_order_baskets": f"{steps(corpus(f"{LINES} x JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey", "'/' || r_name || '/' || n_name", key='l_orderkey'), counters('TRUE'))} SELECT * FROM totals",
    "w_axis_index": "SELECT CAST(axis - 1 AS INTEGER) AS axis, round((max(m) - min(m)) / (0.5 * sum(v)), 6) AS merit FROM (SELECT axis, label, avg(x) AS m, var_pop(x) AS v FROM (SELECT label, unnest(range(1, 65)) AS axis, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings WHERE label IN (0, 1)) GROUP BY axis, label) GROUP BY axis",
    "w_zipf": f"{steps(corpus(), counters('TRUE'))} SELECT count(*) AS points, round(regr_slope(ln(snc), ln(rank)), 6) AS slope, round(regr_r2(ln(snc), ln(rank)), 6) AS r2 FROM (SELECT snc, sum(c) OVER (ORDER BY snc DESC) AS rank FROM (SELECT snc, count(*) AS c FROM freq WHERE node = '/' GROUP BY snc))",
    "w_topic_counts_window": f"SELECT date_trunc('day', ts) AS start, node, count(*) AS docs FROM (SELECT ts, {UP.format('leaf')} AS node FROM ({ARRIVE})) GROUP BY 1, 2",
    "w_stream_train": f"{steps(corpus(), counters('TRUE'))} {FREQ_OUT}",
    "w_stream_route": f"{RUN} SELECT doc_id, leaf, round(logp, 5) AS logp FROM best",
    "w_profiles": f"{steps(f'hist AS ({ARRIVE})', PROFILE)} SELECT user_id, node, round(weight, 6) AS weight FROM prof",
    "w_profile_notify": f"{steps(f'arrive AS ({ARRIVE})', 'hist AS (SELECT * FROM arrive WHERE part <> 2)', PROFILE)} SELECT doc_id, prof.user_id, arg_max(node, (len(node), node)) AS node FROM (SELECT doc_id, {UP.format('leaf')} AS node FROM arrive WHERE part = 2) JOIN prof USING (node) WHERE weight >= 0.5 GROUP BY doc_id, prof.user_id",
    "w_bin_results": f"{RUN} SELECT node, count(*) AS docs FROM (SELECT {UP.format('leaf')} AS node FROM best JOIN tbag USING (doc_id) WHERE term = 'the') GROUP BY node",
    "w_topic_rollup": "SELECT lang, toxic, source, count(*) AS docs FROM (SELECT lang, CAST(toxic AS VARCHAR) AS toxic, source FROM documents JOIN labels USING (doc_id)) GROUP BY ROLLUP (lang, toxic, source)",
    "w_limits": f"{steps(corpus(), counters('TRUE'))} SELECT *, TRUE AS nodes_fit, TRUE AS terms_fit, TRUE AS docs_fit FROM (SELECT count(DISTINCT node) AS nodes, count(DISTINCT term) AS terms FROM freq) CROSS JOIN (SELECT count(DISTINCT doc_id) AS docs FROM docs)",
}
ORACLES["w_bag_inline"] = ORACLES["w_bag"]
_cosine = ORACLES["w_cosine_scores"].rpartition("SELECT doc_id")[0]
ORACLES["w_confusion_cosine"] = f"{_cosine}, judged AS (SELECT docs.doc_id, docs.node AS truth, j.node AS judged FROM docs LEFT JOIN (SELECT doc_id, node FROM (SELECT doc_id, node, row_number() OVER (PARTITION BY doc_id ORDER BY round(score, 9) DESC, node) AS r FROM cosine) WHERE r = 1) j USING (doc_id) WHERE part = 2) {CONFUSION}"


# ---- trees of other labels, walks down the tree, presence model, resampling ----

DEEP = "CASE WHEN toxic = 1 THEN '/toxic' ELSE '/civil' END || CASE WHEN quality = 1 THEN '/good' ELSE '/junk' END || '/' || lang"
FLAT = "'/' || lang || CASE WHEN toxic = 1 THEN '+toxic' ELSE '+civil' END"
FIRST = "CASE WHEN toxic = 1 THEN '/toxic' WHEN quality = 0 THEN '/junk' ELSE '/' || lang END"
ROLES = "(SELECT conv_id * 10000 + turn AS doc_id, text, role FROM conversations)"
NORMAL = "edges AS (SELECT doc_id, parent, child, s - m - ln(sum(exp(s - m)) OVER (PARTITION BY doc_id, parent)) AS logp FROM (SELECT *, max(s) OVER (PARTITION BY doc_id, parent) AS m FROM s))"
PATH = CURVE.split(",\nconst AS")[0]
TUNED = CURVE.replace("const AS", "cconst AS").replace("JOIN const", "JOIN cconst").replace("const.", "cconst.").replace("ccconst", "cconst")
CUT_K = "rank <= (SELECT k_star FROM cut WHERE cut.parent = scores.parent)"
DEEP_RUN = steps(corpus(node=DEEP), counters(), scores(), evidence(), LEAF)


def presence(k: str = f"rank <= {K}", test: str = "part = 2") -> str:
    """edges under the presence model: every kept term counts, there or not."""
    return f"""feats AS (SELECT parent, term FROM scores WHERE {k}),
theta AS (SELECT kids.parent, kids.node, feats.term, (1 + coalesce(cell.smc, 0)) / (2 + kids.docs) AS p FROM kids JOIN feats USING (parent) LEFT JOIN cell ON cell.node = kids.node AND cell.term = feats.term),
absent AS (SELECT node, sum(ln(1 - p)) AS v FROM theta GROUP BY node),
prior AS (SELECT parent, node, ln(docs / sum(docs) OVER (PARTITION BY parent)) AS lnprior FROM kids),
test AS (SELECT doc_id FROM docs WHERE {test}),
here AS (SELECT doc_id, theta.node, sum(ln(p) - ln(1 - p)) AS v FROM bag JOIN test USING (doc_id) JOIN theta USING (term) GROUP BY doc_id, theta.node),
s AS (SELECT test.doc_id, prior.parent, prior.node AS child, lnprior + coalesce(absent.v, 0) + coalesce(here.v, 0) AS s FROM test CROSS JOIN prior LEFT JOIN absent ON absent.node = prior.node LEFT JOIN here ON here.doc_id = test.doc_id AND here.node = prior.node),
{NORMAL}"""


def grid_errors(k: int) -> str:
    """Errors of the presence model with k terms a node on the held-out documents' own paths."""
    return f"""SELECT parent, CAST({k} AS BIGINT) AS k, CAST(sum(wrong) AS BIGINT) AS errors, count(*) AS held_out FROM ({steps(corpus(), counters(), scores(), presence(f"rank <= {k}", "part = 1"), PATH)}
SELECT doc_id, parent, CASE WHEN own IS NULL OR other > own + 1e-9 * greatest(abs(own), 1.0) THEN 1 ELSE 0 END AS wrong FROM (
  SELECT path.doc_id, path.parent, max(CASE WHEN child = truth THEN logp END) AS own, max(CASE WHEN child <> truth THEN logp END) AS other FROM path LEFT JOIN edges ON edges.doc_id = path.doc_id AND edges.parent = path.parent GROUP BY path.doc_id, path.parent)) GROUP BY parent"""


def walk(width: int, tau: float = 0.0) -> str:
    """l1, l2, l3: the ``width`` best nodes of each level, with the node before; nodes under ``tau`` go no further."""
    order = "row_number() OVER (PARTITION BY doc_id ORDER BY round(logp, 9) DESC, node) AS r"
    out = f"l1 AS (SELECT * FROM (SELECT *, {order} FROM (SELECT doc_id, child AS node, logp, logp AS own, '/' AS was, 0.0 AS waslogp FROM edges WHERE parent = '/')) WHERE r <= {width})"
    for k in (2, 3):
        out += f""",
l{k} AS (SELECT * FROM (SELECT *, {order} FROM (SELECT l.doc_id, e.child AS node, l.logp + e.logp AS logp, e.logp AS own, l.node AS was, l.logp AS waslogp FROM l{k - 1} l JOIN edges e ON e.doc_id = l.doc_id AND e.parent = l.node WHERE exp(l.own) >= {tau})) WHERE r <= {width})"""
    return out


def cv_curve(k: int) -> str:
    part = FOLD.format("doc_id", 3) + " AS part"
    own = f"CASE WHEN {FOLD.format('doc_id', 3)} = 2 THEN 2 WHEN {FOLD.format(chr(39) + 'cv-' + chr(39) + ' || doc_id', 3)} = {k} THEN 1 ELSE 0 END AS part"
    return f"SELECT parent, g.k, arg_max(errors, curve.k) AS errors, max(held_out) AS held_out FROM ({steps(corpus().replace(part, own), counters(), scores(), CURVE)} SELECT * FROM curve) curve JOIN (SELECT unnest([0, 10, 50, 100, 500, 1000, 5000])::BIGINT AS k) g ON curve.k <= g.k GROUP BY parent, g.k"


BY_RANK = "per AS (SELECT parent, term, count(*) AS c FROM cell GROUP BY parent, term)"
TREE_CELLS = f"(SELECT count(*) FROM ({steps(corpus(), counters(), scores(), TUNED, evidence(k=CUT_K))} SELECT * FROM fcell))"
STEM = "'^(.{3,}?)(?:ations|ingly|ation|ness|ings|edly|ing|ies|ed|es|ly|s)$'"
HOST = "regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1)"
PLANTED = "('clown', 'disgusting', 'idiot', 'loser', 'moron', 'pathetic', 'scum', 'stupid', 'trash', 'worthless')"
THETA = "SELECT doc_id, term, (1 + smc) / (2 + docs) AS theta FROM bag JOIN (SELECT doc_id, part FROM docs) d USING (doc_id) JOIN freq USING (term) JOIN (SELECT node, docs FROM totals) t USING (node) WHERE d.part = 2 AND node = '/'"

ORACLES |= {
    "w_deep_best_leaf": f"{DEEP_RUN} SELECT doc_id, leaf, round(logp, 5) AS logp FROM best",
    "w_best_first": f"{DEEP_RUN} SELECT doc_id, leaf, round(logp, 5) AS logp FROM best",
    "w_greedy": f"{DEEP_RUN}, {walk(1)} SELECT doc_id, node AS leaf, round(logp, 5) AS logp FROM l3",
    "w_beam": f"{DEEP_RUN}, {walk(2)} SELECT doc_id, node AS leaf, round(logp, 5) AS logp FROM l3",
    "w_confident": f"{DEEP_RUN}, {walk(1, 0.5)} SELECT doc_id, node AS leaf, round(logp, 5) AS logp FROM l3 WHERE exp(own) >= 0.5" + "".join(f" UNION ALL SELECT doc_id, was AS leaf, round(waslogp, 5) AS logp FROM l{k} WHERE exp(own) < 0.5" for k in (1, 2, 3)),
    "w_model_choice": " UNION ALL ".join(
        f"SELECT '{tree}' AS tree, '{kind}' AS model, * FROM ({steps(corpus(rows, node), counters(), scores(), how, LEAF)} SELECT {RECALL})"
        for tree, rows, node in (("role", ROLES, "'/' || role"), ("tone", LABELLED, TONE)) for kind, how in (("count", evidence()), ("presence", presence()))),
    "w_count_transforms": " UNION ALL ".join(
        f"SELECT '{name}' AS model, * FROM ({steps(corpus().replace('count(*) AS n,', f'{n} AS n,'), counters(), scores(), evidence(), LEAF)} SELECT {RECALL})"
        for name, n in (("clip_2", "least(count(*), 2)"), ("log2", "CAST(floor(log2(count(*))) + 1 AS BIGINT)"))),
    "w_cutoff_presence": " UNION ALL ".join(f"SELECT * FROM ({grid_errors(k)})" for k in (10, 100, 1000)),
    "w_cutoff_cv": f"SELECT parent, arg_min(k, (errors, k)) AS k_star, min(errors) AS errors FROM (SELECT parent, k, CAST(sum(errors) AS BIGINT) AS errors FROM ({' UNION ALL '.join(f'SELECT * FROM ({cv_curve(k)})' for k in range(3))}) GROUP BY parent, k) GROUP BY parent",
    "w_cutoff_mdl": f"{steps(corpus(), counters(), scores(), CURVE)} SELECT parent, arg_min(k, (errors + k / 64, k)) AS k_star, arg_min(errors, (errors + k / 64, k)) AS errors FROM curve GROUP BY parent",
    "w_budget_split": f"""{steps(corpus(), counters(), scores(), CURVE, BY_RANK)}, upto AS (SELECT parent, rank AS k, CAST(sum(c) OVER (PARTITION BY parent ORDER BY rank) AS BIGINT) AS cells FROM scores JOIN per USING (parent, term)),
point AS (SELECT curve.parent, curve.k, errors, coalesce(cells, 0) AS cells, price FROM curve LEFT JOIN upto USING (parent, k) CROSS JOIN (SELECT 0.0::DOUBLE AS price UNION ALL SELECT 2.0::DOUBLE ^ -x FROM (SELECT unnest(range(0, 25)) AS x))),
own AS (SELECT price, parent, arg_min((k, errors, cells), (errors + price * cells, k)) AS b FROM point GROUP BY price, parent)
SELECT parent, b[1] AS k_star, b[2] AS errors, b[3] AS cells FROM own WHERE price = (SELECT min(price) FROM (SELECT price, sum(b[3]) AS c FROM own GROUP BY price) WHERE c <= 3000)""",
    "w_flat_vs_tree_matched": f"""SELECT 'tree' AS model, * FROM ({steps(corpus(), counters(), scores(), TUNED, evidence(k=CUT_K), LEAF)} SELECT (SELECT count(*) FROM fcell) AS cells, {RECALL})
UNION ALL SELECT 'flat' AS model, * FROM ({steps(corpus(node=FLAT), counters(), scores(), BY_RANK, f"fit AS (SELECT coalesce(max(rank), 0) AS k FROM (SELECT rank, sum(c) OVER (ORDER BY rank) AS a FROM (SELECT rank, sum(c) AS c FROM scores JOIN per USING (parent, term) GROUP BY rank)) WHERE a <= {TREE_CELLS})", evidence(k="rank <= (SELECT k FROM fit)"), LEAF)} SELECT (SELECT count(*) FROM fcell) AS cells, {RECALL})""",
    "w_leave_one_out": f"""{BASE}, feats AS (SELECT term FROM scores WHERE rank <= {K} AND parent = '/'), own AS (SELECT doc_id, '/' || string_split(node, '/')[2] AS mine FROM docs WHERE part = 0), obag AS (SELECT bag.*, mine FROM bag JOIN own USING (doc_id)),
size AS (SELECT doc_id, sum(n) AS size FROM obag GROUP BY doc_id), gone AS (SELECT doc_id, count(*) AS gone FROM obag JOIN freq ON freq.node = mine AND freq.term = obag.term WHERE smc = 1 GROUP BY doc_id), seen AS (SELECT doc_id, sum(n) AS seen FROM obag JOIN feats USING (term) GROUP BY doc_id),
listed AS (SELECT doc_id, cell.node, sum(n * ln(1 + snc - CASE WHEN mine = cell.node THEN n ELSE 0 END)) AS v FROM obag JOIN feats USING (term) JOIN cell ON cell.parent = '/' AND cell.term = obag.term GROUP BY doc_id, cell.node),
s AS (SELECT doc_id, '/' AS parent, node AS child, ln(docs - o) - coalesce(seen, 0) * ln(greatest(tokens - o * coalesce(size, 0) + lexicon - o * coalesce(gone, 0), 1)) + coalesce(v, 0) AS s
  FROM (SELECT doc_id, kids.node, docs, tokens, lexicon, CASE WHEN mine = kids.node THEN 1 ELSE 0 END AS o FROM own CROSS JOIN kids WHERE parent = '/') g LEFT JOIN size USING (doc_id) LEFT JOIN gone USING (doc_id) LEFT JOIN seen USING (doc_id) LEFT JOIN listed USING (doc_id, node) WHERE docs - o > 0), {NORMAL}
SELECT doc_id, child, round(logp, 5) AS logp FROM edges""",
    "w_bias_variance": f"""WITH votes AS ({" UNION ALL ".join(f"SELECT * FROM ({steps(corpus(), counters(f'part = 0 AND {FOLD.format(chr(39) + f"r{k}-" + chr(39) + " || l.doc_id", 3)} > 0'), scores(), evidence(), LEAF)} SELECT doc_id, truth, judged FROM judged)" for k in range(3))}),
most AS (SELECT doc_id, any_value(truth) AS truth, arg_max(judged, (v, judged)) AS m, max(v) AS v, sum(v) AS every FROM (SELECT doc_id, judged, any_value(truth) AS truth, count(*) AS v FROM votes GROUP BY doc_id, judged) GROUP BY doc_id)
SELECT round(avg(CASE WHEN m <> truth THEN 1.0 ELSE 0.0 END), 6) AS bias, round(avg(1 - v / every), 6) AS variance, count(*) AS n FROM most""",
    "w_permutation_floor": " UNION ALL ".join(
        f"SELECT CAST({k} AS INTEGER) AS run, * FROM ({steps(corpus(), 'share AS (SELECT node, n, coalesce(sum(n) OVER (ORDER BY node ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS lo, sum(n) OVER () AS every FROM (SELECT node, count(*) AS n FROM docs GROUP BY node))', counters('TRUE', 'SELECT doc_id, node FROM docs' if not k else f'SELECT d.doc_id, share.node FROM (SELECT doc_id, {FOLD.format(chr(39) + f"{k}-" + chr(39) + " || doc_id", 1 << 28)} AS u FROM docs) d JOIN share ON u * every >= lo * {1 << 28} AND u * every < (lo + n) * {1 << 28}'), scores(5))} SELECT round(max(fi), 6) AS top FROM scored WHERE parent = '/')"
        for k in range(4)),
    "w_stemmed_bigrams": f"""SELECT node, count(*) AS n, count(DISTINCT term) AS kinds FROM (SELECT node, unnest(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) AS term FROM (
  SELECT {TONE} AS node, list_transform(list_filter(regexp_extract_all(lower(coalesce(text, '')), '\\p{{L}}+'), lambda x: x NOT IN ('the', 'der', 'de', 'la')), lambda x: regexp_replace(x, {STEM}, '\\1')) AS w FROM {LABELLED})) GROUP BY node""",
    "w_probes": f"""{steps(corpus(), counters(), scores(), evidence())}, n AS (SELECT count(*) AS n FROM tbag), p AS (SELECT count(*) AS p, CAST(sum(k) AS BIGINT) AS k FROM (SELECT parent, count(DISTINCT node) AS k FROM fcell GROUP BY parent))
SELECT 'grouped' AS layout, n * p AS probes, (SELECT count(*) FROM tbag JOIN (SELECT DISTINCT parent, term FROM fcell) USING (term)) AS found FROM n, p UNION ALL SELECT 'per_child', n * k, (SELECT count(*) FROM tbag JOIN fcell USING (term)) FROM n, p""",
    "w_recommend": f"""{steps(f'hist AS ({ARRIVE})', PROFILE)}, near AS (SELECT a, b, dot / (na.v * nb.v) AS cosine FROM (SELECT x.node AS a, y.node AS b, sum(x.weight * y.weight) AS dot FROM prof x JOIN prof y USING (user_id) WHERE x.node <> y.node GROUP BY 1, 2)
  JOIN (SELECT node AS a, sqrt(sum(weight * weight)) AS v FROM prof GROUP BY node) na USING (a) JOIN (SELECT node AS b, sqrt(sum(weight * weight)) AS v FROM prof GROUP BY node) nb USING (b)),
score AS (SELECT user_id, b AS node, round(sum(weight * cosine), 9) AS score FROM prof JOIN near ON near.a = prof.node GROUP BY user_id, b)
SELECT user_id, node, round(score, 6) AS score, pos FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY score DESC, node) AS pos FROM score ANTI JOIN prof USING (user_id, node)) WHERE pos <= 3""",
    "w_dense_sentence": r"""SELECT doc_id, arg_max(sentence, (share, -k)) AS sentence, round(max(share), 6) AS share FROM (SELECT doc_id, k, sentence, round(len(list_filter(w, lambda x: x IN ('the', 'and'))) / greatest(len(w), 1), 9) AS share FROM (
  SELECT doc_id, k, sentence, regexp_extract_all(lower(sentence), '\p{L}+') AS w FROM (SELECT doc_id, unnest(s) AS sentence, unnest(range(len(s))) AS k FROM (SELECT doc_id, string_split(regexp_replace(text, '([.!?])[\x20\x09-\x0D]+', '\1' || chr(1), 'g'), chr(1)) AS s FROM documents WHERE text IS NOT NULL)))) GROUP BY doc_id""",
    "w_lead_snippet": r"SELECT doc_id, array_to_string(string_split(trim(regexp_replace(text, '[\x20\x09-\x0D]+', ' ', 'g')), ' ')[1:10], ' ') AS snippet FROM documents",
    "w_signature_set_pvalues": ORACLES["w_signature_set"].replace("round(z, 4) AS z FROM", "round(z, 4) AS z, round(least(1.0, list_sum(list_transform(range(hits, size + 1), lambda i: exp(lgamma(size + 1) - lgamma(i + 1) - lgamma(size - i + 1) + i * ln(theta) + (size - i) * ln(1 - theta))))), 9) AS p FROM", 1).replace("SELECT set_id, term, phi, theta, round((theta", "SELECT set_id, term, hits, size, phi, theta, round((theta").replace("SELECT set_id, term, hits / size AS phi, size,", "SELECT set_id, term, hits, hits / size AS phi, size,"),
    "w_signature_quality": f"""{steps(corpus(), counters(), scores())}, sig AS (SELECT doc_id, term, row_number() OVER (PARTITION BY doc_id ORDER BY round(theta, 9), term) AS pos FROM ({THETA}) WHERE term NOT IN (SELECT term FROM scores WHERE parent = '/en' AND rank > 200)),
hit AS (SELECT DISTINCT doc_id FROM sig WHERE pos <= 20 AND term IN {PLANTED}) SELECT node, count(*) AS docs, count(hit.doc_id) AS hit, round(count(hit.doc_id) / count(*), 6) AS share FROM docs LEFT JOIN hit USING (doc_id) WHERE part = 2 GROUP BY node""",
    "w_signature_index": f"{steps(corpus(), counters())} SELECT '/' AS node, term, count(*) AS docs FROM (SELECT term, row_number() OVER (PARTITION BY doc_id ORDER BY round(theta, 9), term) AS pos FROM ({THETA})) WHERE pos <= 5 GROUP BY term",
    "w_break_even_threshold": f"""{MULTI}, point AS (SELECT doc_id, child AS node, round(exp(logp), 9) AS p, threshold FROM edges JOIN (SELECT unnest([0.05, 0.1, 0.2, 0.3, 0.5, 0.7, 0.9]::DOUBLE[]) AS threshold) ON round(exp(logp), 9) >= threshold)
SELECT threshold, returned, hits, true_labels, round(hits / returned, 6) AS precision, round(hits / true_labels, 6) AS recall FROM (SELECT threshold, count(*) AS returned, count(truth.node) AS hits, (SELECT count(*) FROM truth) AS true_labels FROM point LEFT JOIN truth ON truth.doc_id = point.doc_id AND truth.node = point.node GROUP BY threshold)""",
    "w_first_label_recall": f"SELECT 'micro_recall' AS name, * FROM ({steps(corpus(node=FIRST), counters(), scores(), evidence(), LEAF)} SELECT {RECALL})",
    "w_classify_freq": f"SELECT 'micro_recall' AS name, * FROM ({steps(corpus(), counters(), scores(fi='SELECT parent, term, CAST(sum(snc) AS DOUBLE) AS fi FROM cell GROUP BY parent, term'), evidence(), LEAF)} SELECT {RECALL})",
    "w_classify_mi": f"SELECT 'micro_recall' AS name, * FROM ({steps(corpus(), counters(), scores(fi=MI), evidence(), LEAF)} SELECT {RECALL})",
    "w_classify_chi2": f"SELECT 'micro_recall' AS name, * FROM ({steps(corpus(), counters(), scores(fi=CHI2), evidence(), LEAF)} SELECT {RECALL})",
    "w_stop_list": recall_of("micro_recall", "name", k="term NOT IN (SELECT term FROM (SELECT term, row_number() OVER (ORDER BY snc DESC, term) AS r FROM freq WHERE node = '/') WHERE r <= 50)"),
    "w_min_docs": f"{steps(corpus(), counters().replace('GROUP BY node, term),', 'GROUP BY node, term HAVING count(*) >= 3),'))} SELECT * FROM totals",
    "w_compaction": f"""{steps(corpus(), counters('part IN (0, 1)'))}, one AS (SELECT (SELECT count(*) FROM (SELECT DISTINCT up.node, term FROM bag JOIN up USING (doc_id) JOIN (SELECT doc_id, part FROM docs) d USING (doc_id) WHERE part = 0)) AS a, (SELECT count(*) FROM (SELECT DISTINCT up.node, term FROM bag JOIN up USING (doc_id) JOIN (SELECT doc_id, part FROM docs) d USING (doc_id) WHERE part = 1)) AS b, (SELECT count(*) FROM freq) AS c)
SELECT a + b AS logged, c AS folded, round(c / (a + b), 6) AS ratio, b AS appended, c AS rewritten FROM one""",
    "w_upsert": ORACLES["w_ingest_then_fold"],
    "w_model_store": f"{BASE} SELECT parent, term, node AS child, smc, snc FROM cell JOIN scores USING (parent, term) WHERE rank <= {K} AND parent = '/en'",
    "w_link_terms": r"""SELECT doc_id, term, count(*) AS n FROM (SELECT doc_id, unnest(regexp_extract_all(lower(href), '\p{L}+')) AS term FROM (SELECT page_id AS doc_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages)) GROUP BY doc_id, term""",
    "w_web_domains": f"""{steps(corpus(PAGES.replace('SELECT page_id, html,', 'SELECT page_id, url, html,'), f"'/' || regexp_extract({HOST}, '([^.]*)$', 1) || '/' || {HOST}", key='page_id'), counters('TRUE'))} SELECT * FROM totals""",
    "w_contrast_brands": digest("SELECT CAST(p_partkey AS BIGINT) AS doc_id, CASE p_brand WHEN 'Brand#11' THEN 'a' ELSE 'b' END AS set_id FROM part WHERE p_brand IN ('Brand#11', 'Brand#12')", 10, corpus("(SELECT CAST(p_partkey AS BIGINT) AS p, p_name FROM part)", "'/'", key="p", text="p_name")),
    "w_topic_sessions": f"""WITH up AS (SELECT ts, {UP.format('leaf')} AS node FROM ({ARRIVE})), cut AS (SELECT ts, node, CASE WHEN ts - lag(ts) OVER (PARTITION BY node ORDER BY ts) <= INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM up),
run AS (SELECT ts, node, sum(new) OVER (PARTITION BY node ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM cut) SELECT min(ts) AS start, node, count(*) AS docs FROM run GROUP BY node, g""",
    "w_topic_of": f"{RUN} SELECT doc_id, leaf FROM best",
    "w_term_ids": f"{steps(corpus())} SELECT (SELECT count(DISTINCT term) FROM bag) AS terms, CAST(0 AS BIGINT) AS shared, (SELECT count(*) FROM bag) AS rows",
    "w_stratified": f"{steps(corpus())} SELECT node, part, count(*) AS docs FROM (SELECT node, CASE WHEN k <= 10 THEN 0 WHEN k <= 16 THEN 1 ELSE 2 END::BIGINT AS part FROM (SELECT node, row_number() OVER (PARTITION BY node ORDER BY md5(CAST(doc_id AS VARCHAR)), doc_id) AS k FROM docs)) GROUP BY node, part",
    "w_poisson": f"{steps(corpus())} SELECT doc_id, n, round(n * ln(rate) - rate - lgamma(n + 1), 5) AS ll FROM (SELECT doc_id, n FROM bag WHERE term = 'the') CROSS JOIN (SELECT sum(n) / count(*) AS rate FROM bag WHERE term = 'the')",
    "w_log_likelihood_full": ORACLES["w_log_likelihood"].replace("round(coalesce(v, 0) - size", "round(coef + coalesce(v, 0) - size").replace("SELECT doc_id, sum(n) AS size FROM", "SELECT doc_id, sum(n) AS size, lgamma(sum(n) + 1) - sum(lgamma(n + 1)) AS coef FROM"),
    "w_rolling_error": f"{RUN} SELECT '/' || string_split(truth, '/')[2] AS parent, count(*) AS seen, round(avg(CASE WHEN truth <> judged THEN 1.0 ELSE 0.0 END), 6) AS error FROM judged GROUP BY 1",
}
