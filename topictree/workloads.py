"""The experiment workloads on the given tables; each takes (spark, sf_dir)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topictree.baselines.cosine import cosine_classify, cosine_scores
from topictree.functions.columns import ROOT, fold_of, poisson_logpmf, stemmed
from topictree.operators import cutoff, maintain, measures, router, search, signatures, stats
from topictree.operators.discriminants import noise_terms, permutation_floor, take_features
from topictree.oracles import ORACLES  # noqa: F401  (read by the driver's entry)
from topictree.plans.training import stratified, train
from topictree.session import shared_path, written
from topictree.sources import tables

K = 100  # terms a node where a workload fixes them
PLANTED = ["clown", "disgusting", "idiot", "loser", "moron", "pathetic", "scum", "stupid", "trash", "worthless"]  # fixed values: words of the given tables
R = 6  # digits of printed numbers


def _r(c: str, digits: int = R):
    return F.round(F.col(c), digits).alias(c)


def w_bag(spark: SparkSession, sf: str) -> DataFrame:
    return stats.bag(tables.tone_tree(spark, sf)).select("doc_id", "term", "n", "len", _r("frac", 9))


def w_bag_inline(spark: SparkSession, sf: str) -> DataFrame:
    """The same bag counted inside each row, without an exchange."""
    return stats.bag(tables.tone_tree(spark, sf), strategy="inline").select("doc_id", "term", "n", "len", _r("frac", 9))


def w_doc_length(spark: SparkSession, sf: str) -> DataFrame:
    return stats.tokens(tables.tone_tree(spark, sf)).select("doc_id", F.size("terms").cast("bigint").alias("len"))


def w_stemmed_bigrams(spark: SparkSession, sf: str) -> DataFrame:
    """Pairs of stems without a stop list's words, by topic: phrases are terms like others."""
    rows = stats.tokens(tables.tone_tree(spark, sf), stop=["the", "der", "de", "la"], stemmer=stemmed, ngrams=2)
    return rows.select("node", F.explode("terms").alias("term")).where(F.col("term").contains(" ")).groupBy("node").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("term").alias("kinds"))


def _counted(spark: SparkSession, sf: str):
    docs = tables.tone_tree(spark, sf)
    labels = docs.select("doc_id", "node")
    freq = stats.frequency(stats.bag(docs), labels)
    return docs, labels, freq


def w_class_totals(spark: SparkSession, sf: str) -> DataFrame:
    _, labels, freq = _counted(spark, sf)
    return stats.totals(freq, labels)


def w_frequency_table(spark: SparkSession, sf: str) -> DataFrame:
    return _counted(spark, sf)[2].select("node", "term", "smc", "snc", _r("sf1", 9), _r("sf2", 9))


def w_discriminants_top(spark: SparkSession, sf: str) -> DataFrame:
    return train(tables.tone_tree(spark, sf)).scores.where("rank <= 20").select("parent", "term", _r("fi"), "rank")


def w_discriminants_source(spark: SparkSession, sf: str) -> DataFrame:
    return train(tables.source_tree(spark, sf), min_docs=3).scores.where("rank <= 10").select("parent", "term", _r("fi"), "rank")


def _criterion(method: str):
    def query(spark: SparkSession, sf: str) -> DataFrame:
        return train(tables.tone_tree(spark, sf), method=method).scores.where("rank <= 20").select("parent", "term", _r("fi"))

    query.__doc__ = f"First terms by the criterion {method}."
    return query


def w_node_model(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    flat = t.model(take_features(t.scores, K)).records.select("parent", "term", F.explode("kids").alias("x"))
    return flat.select("parent", "term", F.col("x.child").alias("child"), F.col("x.smc").alias("smc"), F.col("x.snc").alias("snc"))


def w_noise_terms(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    return noise_terms(t.scores, K).groupBy("parent").agg(F.count(F.lit(1)).alias("noise"))


def _curve(spark: SparkSession, sf: str, corpus=tables.tone_tree):
    t = train(corpus(spark, sf))
    return t, written(cutoff.cutoff_curve(t.part_bags(1), t.labels(1), t.scores, t.freq, t.total), "curve")


def w_cutoff_curve(spark: SparkSession, sf: str) -> DataFrame:
    return _curve(spark, sf)[1]


def w_best_cutoff(spark: SparkSession, sf: str) -> DataFrame:
    return cutoff.best_cutoff(_curve(spark, sf)[1])


def w_best_cutoff_one_se(spark: SparkSession, sf: str) -> DataFrame:
    """The smallest prefix within a standard error of the least error, and the share of the lexicon that it is."""
    t, curve = _curve(spark, sf)
    n = t.scores.groupBy("parent").agg(F.count(F.lit(1)).alias("terms"))
    return cutoff.best_cutoff(curve, rule="one_se").join(n, "parent").select("parent", "k_star", "errors", "terms", F.round(F.col("k_star") / F.col("terms"), R).alias("share"))


def w_cutoff_naive(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    return cutoff.cutoff_grid(t.part_bags(1), t.labels(1), t.scores, t.freq, t.total, [0, 10, 100, 1000])


def w_cutoff_presence(spark: SparkSession, sf: str) -> DataFrame:
    """Errors by prefix length under the presence model, whose constants move with the prefix."""
    t = train(tables.tone_tree(spark, sf))
    return cutoff.cutoff_grid(t.part_bags(1), t.labels(1), t.scores, t.freq, t.total, [10, 100, 1000], kind="presence")


def _routed(spark: SparkSession, sf: str, how: str = "best_leaf", corpus=tables.tone_tree, k=K, **model):
    t = train(corpus(spark, sf))
    m = t.model(take_features(t.scores, k), **model)
    return t, m, router.classify(t.part_bags(2), t.labels(2), m, how)


def w_posterior_root(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    m = t.model(take_features(t.scores, K))
    return router.edges(t.part_bags(2), t.labels(2), m).where(F.col("parent") == ROOT).select("doc_id", "child", _r("logp", 5))


def w_posterior_per_child_layout(spark: SparkSession, sf: str) -> DataFrame:
    """The same decisions by looking up every child's counter on its own."""
    t = train(tables.tone_tree(spark, sf))
    m = t.model(take_features(t.scores, K))
    return router.edges(t.part_bags(2), t.labels(2), m, layout="per_child").where(F.col("parent") == ROOT).select("doc_id", "child", _r("logp", 5))


def w_best_leaf(spark: SparkSession, sf: str) -> DataFrame:
    return _routed(spark, sf)[2].select("doc_id", "leaf", _r("logp", 5))


def _way(how: str):
    def query(spark: SparkSession, sf: str) -> DataFrame:
        return _routed(spark, sf, how, tables.deep_tree)[2].select("doc_id", "leaf", _r("logp", 5))

    query.__doc__ = f"Leaves of the three-level tree by {how}."
    return query


def _judged(t, routed: DataFrame) -> DataFrame:
    return t.labels(2).select("doc_id", F.col("node").alias("truth")).join(routed.select("doc_id", F.col("leaf").alias("judged")), "doc_id", "left")


def w_confusion_tree(spark: SparkSession, sf: str) -> DataFrame:
    t, _, routed = _routed(spark, sf)
    return measures.confusion(_judged(t, routed)).select("truth", "judged", "docs", _r("row_pct"))


def w_level_errors(spark: SparkSession, sf: str) -> DataFrame:
    t, _, routed = _routed(spark, sf)
    return measures.level_errors(_judged(t, routed))


def _tuned(spark: SparkSession, sf: str, corpus: DataFrame):
    t = train(corpus)
    k = cutoff.best_cutoff(written(cutoff.cutoff_curve(t.part_bags(1), t.labels(1), t.scores, t.freq, t.total), "curve"))
    m = t.model(take_features(t.scores, written(k, "cutoffs")))
    return t, m, router.classify(t.part_bags(2), t.labels(2), m)


def w_flat_vs_tree(spark: SparkSession, sf: str) -> DataFrame:
    """Recall and stored cells of the tree and of the flat classifier, each at its own cutoffs, and of cosine."""
    out = []
    for name, flat in (("tree", False), ("flat", True)):
        c = tables.tone_tree(spark, sf)
        t, m, routed = _tuned(spark, sf, router.flatten(c) if flat else c)
        cells = router.model_size(m).agg(F.sum("cells").alias("cells"))
        out.append(measures.micro_recall(_judged(t, routed)).crossJoin(cells).select(F.lit(name).alias("model"), "cells", _r("value"), "n"))
    return out[0].unionByName(out[1])


def w_flat_vs_tree_matched(spark: SparkSession, sf: str) -> DataFrame:
    """The same at equal model size: the flat one may store as many cells as the tree."""
    c = written(tables.tone_tree(spark, sf), "tone")
    t, m, routed = _tuned(spark, sf, c)
    cells = router.model_size(m).agg(F.sum("cells")).first()[0] or 0
    f = train(router.flatten(c))
    fm = f.model(take_features(f.scores, router.match_size(f.freq, f.scores, int(cells))))
    flat = router.classify(f.part_bags(2), f.labels(2), fm)
    size = lambda x: router.model_size(x).agg(F.sum("cells").alias("cells"))
    a = measures.micro_recall(_judged(t, routed)).crossJoin(size(m)).select(F.lit("tree").alias("model"), "cells", _r("value"), "n")
    return a.unionByName(measures.micro_recall(_judged(f, flat)).crossJoin(size(fm)).select(F.lit("flat").alias("model"), "cells", _r("value"), "n"))


def w_all_terms(spark: SparkSession, sf: str) -> DataFrame:
    """Confusion without any selection of terms: overfitting to the noise words."""
    t, _, routed = _routed(spark, sf, k=None)
    return measures.micro_recall(_judged(t, routed)).select("name", _r("value"), "n")


def w_cosine_scores(spark: SparkSession, sf: str) -> DataFrame:
    c = tables.tone_tree(spark, sf)
    t = train(c)
    return cosine_scores(t.part_bags(0), t.labels(0), t.part_bags(2)).select("doc_id", "node", _r("score"))


def w_confusion_cosine(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    return measures.confusion(_judged(t, cosine_classify(t.part_bags(0), t.labels(0), t.part_bags(2), t.labels(2)))).select("truth", "judged", "docs", _r("row_pct"))


def w_latent_gaussian(spark: SparkSession, sf: str) -> DataFrame:
    from topictree.baselines.latent import latent_gaussian

    t = train(tables.tone_tree(spark, sf))
    return measures.micro_recall(_judged(t, latent_gaussian(t.part_bags(0), t.labels(0), t.part_bags(2))))


def w_model_choice(spark: SparkSession, sf: str) -> DataFrame:
    """Count against presence model on turns by role and on the tone tree, same terms."""
    out = None
    for tree, corpus in (("role", tables.role_tree), ("tone", tables.tone_tree)):
        t = train(corpus(spark, sf))
        for kind in ("count", "presence"):
            m = t.model(take_features(t.scores, K), kind=kind)
            one = measures.micro_recall(_judged(t, router.classify(t.part_bags(2), t.labels(2), m))).select(F.lit(tree).alias("tree"), F.lit(kind).alias("model"), _r("value"), "n")
            out = one if out is None else out.unionByName(one)
    return out


def w_count_transforms(spark: SparkSession, sf: str) -> DataFrame:
    """Models between counts and presence: counts clipped at two, and by powers of two."""
    out = None
    for name, how in (("clip_2", ("clip", 2)), ("log2", ("log2",))):
        t = train(tables.tone_tree(spark, sf), transform=how)
        one = measures.micro_recall(_judged(t, router.classify(t.part_bags(2), t.labels(2), t.model(take_features(t.scores, K))))).select(F.lit(name).alias("model"), _r("value"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def w_estimators(spark: SparkSession, sf: str) -> DataFrame:
    """Recall under laws of succession, lexicons and priors."""
    t = train(tables.tone_tree(spark, sf))
    feats = take_features(t.scores, K)
    out = None
    for name, how in (("laplace", {}), ("maximum_likelihood", {"alpha": 0.0}), ("additive_0.1", {"alpha": 0.1}), ("parent_lexicon", {"lexicon": "parent"}), ("feature_lexicon", {"lexicon": "features"}), ("uniform_prior", {"prior": "uniform"})):
        one = measures.micro_recall(_judged(t, router.classify(t.part_bags(2), t.labels(2), t.model(feats, **how)))).select(F.lit(name).alias("model"), _r("value"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def w_learning_curve(spark: SparkSession, sf: str) -> DataFrame:
    """Recall at nested shares of the training documents."""
    from topictree.operators.discriminants import discriminants

    t = train(tables.tone_tree(spark, sf))
    out = None
    for pct in (10, 20, 40, 60, 80, 100):
        some = t.labels(0).where(fold_of(F.concat(F.lit("s"), F.col("doc_id").cast("string")), 100) < pct)
        freq = written(stats.frequency(t.part_bags(0), some), "curve-frequency")
        total = stats.totals(freq, some)
        m = router.node_models(freq, total, take_features(discriminants(freq, total), K))
        one = measures.micro_recall(_judged(t, router.classify(t.part_bags(2), t.labels(2), m))).select(F.lit(pct).alias("pct"), _r("value"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def _multilabel(spark: SparkSession, sf: str):
    docs, labels = tables.many_labels(spark, sf)
    labels = written(labels, "many-labels")
    t = train(docs, labels=labels, many=True)
    m = t.model(take_features(t.scores, K))
    test = t.corpus.where("part = 2").select("doc_id")
    ranked = router.best(router.leaf_scores(router.edges(t.part_bags(2), test, m), m), 6).select("doc_id", F.col("leaf").alias("node"), "rank")
    return written(ranked, "ranked"), labels.join(test, "doc_id", "left_semi")


def w_multilabel_pr(spark: SparkSession, sf: str) -> DataFrame:
    ranked, truth = _multilabel(spark, sf)
    return measures.precision_recall(ranked, truth, [1, 2, 3, 4, 5, 6]).select("k", "returned", "hits", "true_labels", _r("precision"), _r("recall"))


def w_break_even(spark: SparkSession, sf: str) -> DataFrame:
    ranked, truth = _multilabel(spark, sf)
    return measures.break_even(measures.precision_recall(ranked, truth, [1, 2, 3, 4, 5, 6])).select("name", _r("value"))


def w_break_even_threshold(spark: SparkSession, sf: str) -> DataFrame:
    """Precision and recall along a probability threshold instead of a number of classes."""
    docs, labels = tables.many_labels(spark, sf)
    labels = written(labels, "many-labels")
    t = train(docs, labels=labels, many=True)
    m = t.model(take_features(t.scores, K))
    test = t.corpus.where("part = 2").select("doc_id")
    scored = router.leaf_scores(router.edges(t.part_bags(2), test, m), m).withColumnRenamed("leaf", "node")
    return measures.threshold_curve(scored, labels.join(test, "doc_id", "left_semi"), [0.05, 0.1, 0.2, 0.3, 0.5, 0.7, 0.9]).select("threshold", "returned", "hits", "true_labels", _r("precision"), _r("recall"))


def w_first_label_recall(spark: SparkSession, sf: str) -> DataFrame:
    """Single-label classification of many-labelled documents: each has its first label (toxic, junk, language) alone."""
    t, _, routed = _routed(spark, sf, corpus=tables.first_labels)
    return measures.micro_recall(_judged(t, routed)).select("name", _r("value"), "n")


def w_signature_doc(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    return signatures.signature(t.part_bags(2), t.freq, t.total, ROOT, 5).select("doc_id", "node", "pos", "term", _r("theta"))


def w_signature_deviation(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    return signatures.signature(t.part_bags(2), t.freq, t.total, "/en", 5, how="deviation").select("doc_id", "node", "pos", "term", _r("theta", 4))


def w_signature_path(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    return signatures.path_signatures(t.part_bags(2), t.labels(2), t.freq, t.total, 3).select("doc_id", "node", "pos", "term", _r("theta"))


def w_signature_set(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    sets = t.labels(2).select("doc_id", F.col("node").alias("set_id"))
    return signatures.signature_set(t.part_bags(2), sets, t.freq, t.total, ROOT, 10).select("set_id", "node", "pos", "term", _r("phi"), _r("theta"), _r("z", 4))


def w_signature_set_pvalues(spark: SparkSession, sf: str) -> DataFrame:
    """Set signatures with the exact binomial tail."""
    t = train(tables.tone_tree(spark, sf))
    sets = t.labels(2).select("doc_id", F.col("node").alias("set_id"))
    return signatures.signature_set(t.part_bags(2), sets, t.freq, t.total, ROOT, 10, pvalue="exact").select("set_id", "node", "pos", "term", _r("phi"), _r("theta"), _r("z", 4), _r("p", 9))


def w_signature_quality(spark: SparkSession, sf: str) -> DataFrame:
    """Documents whose signature holds one of the words that make the tables' documents toxic, by topic."""
    t = train(tables.tone_tree(spark, sf))
    noise = noise_terms(t.scores, 200).where(F.col("parent") == "/en").select("term")
    sigs = signatures.signature(t.part_bags(2), t.freq, t.total, ROOT, 20, drop=noise)
    return measures.signature_quality(sigs, PLANTED, t.labels(2)).select("node", "docs", "hit", _r("share"))


def w_signature_index(spark: SparkSession, sf: str) -> DataFrame:
    """Documents by signature term, read back from the index."""
    t = train(tables.tone_tree(spark, sf))
    path = shared_path(spark, "signatures")
    signatures.signature_index(signatures.signature(t.part_bags(2), t.freq, t.total, ROOT, 5), path)
    return spark.read.parquet(path).groupBy("node", "term").agg(F.count(F.lit(1)).alias("docs"))


def w_cluster_digest(spark: SparkSession, sf: str) -> DataFrame:
    """Documents with a keyword, clustered by source: each cluster's own terms."""
    docs = tables.spread(tables.table(spark, sf, "documents"))
    bags = written(stats.bag(docs), "bags")
    hit = search.search(bags, ["the"]).join(docs.select("doc_id", "source"), "doc_id").select("doc_id", F.col("source").alias("set_id"))
    return signatures.digest(bags, hit, 5).select("set_id", "pos", "term", _r("fi"))


def w_contrast_sets(spark: SparkSession, sf: str) -> DataFrame:
    docs = tables.spread(tables.table(spark, sf, "documents"))
    return signatures.contrast(written(stats.bag(docs), "bags"), docs.where("source = 'src0'").select("doc_id"), docs.where("source = 'src1'").select("doc_id"), 10).select("set_id", "pos", "term", _r("fi"))


def w_contrast_periods(spark: SparkSession, sf: str) -> DataFrame:
    """Orders of two periods by their parts' words."""
    t = lambda n: tables.table(spark, sf, n)
    rows = t("lineitem").join(t("part").select("p_partkey", "p_name"), F.col("l_partkey") == F.col("p_partkey")).groupBy("l_orderkey").agg(F.concat_ws(" ", F.collect_list("p_name")).alias("text")).select(F.col("l_orderkey").alias("doc_id"), "text")
    bags = written(stats.bag(rows), "bags")
    year = t("orders").select(F.col("o_orderkey").alias("doc_id"), F.year("o_orderdate").alias("y")).join(rows.select("doc_id"), "doc_id", "left_semi")
    return signatures.contrast(bags, year.where("y between 1995 and 1996").select("doc_id"), year.where("y between 1997 and 1998").select("doc_id"), 10).select("set_id", "pos", "term", _r("fi"))


def w_associations(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    feats = t.scores.where("parent = '/' and rank <= 100")
    return signatures.associations(t.bags, feats, t.labels(), "/en").select("node", "a", "b", "docs_ab", _r("lift"), _r("z", 4))


def w_topic_paths_for_query(spark: SparkSession, sf: str) -> DataFrame:
    c = tables.tone_tree(spark, sf)
    return search.topic_paths(stats.bag(c), c.select("doc_id", "node"), ["the", "der"]).select("node", "docs", "hits", _r("share"))


def w_topic_paths_prefix(spark: SparkSession, sf: str) -> DataFrame:
    c = tables.tone_tree(spark, sf)
    return search.topic_paths(stats.bag(c), c.select("doc_id", "node"), prefix="thi").select("node", "docs", "hits", _r("share"))


def w_search_within(spark: SparkSession, sf: str) -> DataFrame:
    c = tables.tone_tree(spark, sf)
    return search.search(stats.bag(c), ["the", "and"], labels=c.select("doc_id", "node"), within="/en/toxic").select("doc_id", "hits", _r("score", 9))


def w_search_plus_minus(spark: SparkSession, sf: str) -> DataFrame:
    return search.search(stats.bag(tables.spread(tables.table(spark, sf, "documents"))), ["the"], ["trash", "idiot"]).select("doc_id", "hits", _r("score", 9))


def w_ingest_then_fold(spark: SparkSession, sf: str) -> DataFrame:
    """Counters of parts 0 and 1 by training on part 0 and adding part 1."""
    t = train(tables.tone_tree(spark, sf))
    return maintain.fold(t.freq.unionByName(maintain.ingest(t.part_bags(1), t.labels(1)))).select("node", "term", "smc", "snc", _r("sf1", 9), _r("sf2", 9))


def w_retract(spark: SparkSession, sf: str) -> DataFrame:
    """Counters of part 0 by training on parts 0 and 1 and taking part 1 out."""
    t = train(tables.tone_tree(spark, sf), parts=(0, 1))
    return maintain.fold(t.freq.unionByName(maintain.retract(t.part_bags(1), t.labels(1)))).select("node", "term", "smc", "snc", _r("sf1", 9), _r("sf2", 9))


def w_relabel(spark: SparkSession, sf: str) -> DataFrame:
    """Counters after all toxic documents of one language moved to civil."""
    t = train(tables.tone_tree(spark, sf))
    old = t.labels(0).where("node = '/en/toxic'")
    log = maintain.relabel(t.part_bags(0), old, old.withColumn("node", F.lit("/en/civil")))
    return maintain.fold(t.freq.unionByName(log)).select("node", "term", "smc", "snc", _r("sf1", 9), _r("sf2", 9))


def w_regraft(spark: SparkSession, sf: str) -> DataFrame:
    """Counters after one language's toxic documents were grafted under another language's topic."""
    t = train(tables.tone_tree(spark, sf))
    return maintain.regraft(t.freq, "/en/toxic", "/de/civil").select("node", "term", "smc", "snc", _r("sf1", 9), _r("sf2", 9))


def w_leave_one_out(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    return router.leave_one_out(t.part_bags(0), t.labels(0), t.freq, t.total, take_features(t.scores, K)).where(F.col("parent") == ROOT).select("doc_id", "child", _r("logp", 5))


def w_log_likelihood(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    return router.log_likelihood(t.part_bags(2), t.freq, t.total).select("doc_id", "node", _r("ll", 4))


def w_web_pages(spark: SparkSession, sf: str) -> DataFrame:
    """Pages without tags routed by language."""
    t, _, routed = _routed(spark, sf, corpus=tables.page_tree)
    return measures.confusion(_judged(t, routed)).select("truth", "judged", "docs", _r("row_pct"))


def w_order_baskets(spark: SparkSession, sf: str) -> DataFrame:
    """Orders as documents under regions and nations: totals of the native tree."""
    c = written(tables.order_tree(spark, sf), "orders")
    labels = c.select("doc_id", "node")
    return stats.totals(stats.frequency(stats.bag(c), labels), labels)


def w_fisher_direction(spark: SparkSession, sf: str) -> DataFrame:
    """Accuracy of the dense two-class direction on vectors that it wasn't made from."""
    from topictree.baselines.fisher import fisher_direction, project

    v = tables.table(spark, sf, "embeddings").withColumn("part", fold_of(F.col("vec_id"), 3))
    alpha, cut = fisher_direction(v.where("part < 2"), "embedding", "label", 0, 1)
    p = project(v.where("label in (0, 1) and part = 2"), "embedding", alpha)
    return p.agg(F.avg(((F.col("projection") > cut) == (F.col("label") == 0)).cast("double")).alias("value"), F.count(F.lit(1)).alias("n"))


def w_axis_index(spark: SparkSession, sf: str) -> DataFrame:
    from topictree.baselines.fisher import axis_index

    return axis_index(tables.table(spark, sf, "embeddings"), "embedding", "label", 0, 1).select("axis", _r("merit"))


def w_zipf(spark: SparkSession, sf: str) -> DataFrame:
    return stats.rank_frequency(_counted(spark, sf)[2]).select("points", _r("slope"), _r("r2"))


def w_model_size(spark: SparkSession, sf: str) -> DataFrame:
    t = train(tables.tone_tree(spark, sf))
    return router.model_size(t.model(take_features(t.scores, K)))


def w_probes(spark: SparkSession, sf: str) -> DataFrame:
    """Look-ups by layout of the model."""
    t = train(tables.tone_tree(spark, sf))
    records = t.model(take_features(t.scores, K)).records
    out = [measures.probes(t.part_bags(2), records, x).select(F.lit(x).alias("layout"), "probes", "found") for x in ("grouped", "per_child")]
    return out[0].unionByName(out[1])


def w_permutation_floor(spark: SparkSession, sf: str) -> DataFrame:
    c = tables.tone_tree(spark, sf)
    return permutation_floor(written(stats.bag(c), "bags"), written(c.select("doc_id", "node"), "labels")).select("run", _r("top"))


def w_bias_variance(spark: SparkSession, sf: str) -> DataFrame:
    from topictree.operators.discriminants import discriminants

    t = train(tables.tone_tree(spark, sf))
    runs = []
    for k in range(3):
        some = t.labels(0).where(fold_of(F.concat(F.lit(f"r{k}-"), F.col("doc_id").cast("string")), 3) > 0)
        freq = written(stats.frequency(t.part_bags(0), some), "resampled")
        total = stats.totals(freq, some)
        runs.append(written(router.classify(t.part_bags(2), t.labels(2), router.node_models(freq, total, take_features(discriminants(freq, total), K))), "run"))
    return measures.bias_variance(runs, t.labels(2).select("doc_id", F.col("node").alias("truth"))).select(_r("bias"), _r("variance"), "n")


def w_cutoff_cv(spark: SparkSession, sf: str) -> DataFrame:
    """Cutoffs by cross-validation: errors at each length summed over three folds, and the best length."""
    from topictree.plans.training import cross_validated

    return cutoff.best_cutoff(cross_validated(tables.tone_tree(spark, sf).where("part < 2"), [0, 10, 50, 100, 500, 1000, 5000]))


def w_cutoff_mdl(spark: SparkSession, sf: str) -> DataFrame:
    """Cutoffs when each kept term costs a sixty-fourth of an error."""
    return cutoff.best_cutoff(_curve(spark, sf)[1], rule="mdl", penalty=1 / 64)


def w_budget_split(spark: SparkSession, sf: str) -> DataFrame:
    """A budget of 3,000 stored cells shared among the tree's nodes."""
    t, curve = _curve(spark, sf)
    return router.budget_split(curve, t.freq, t.scores, 3000)


def w_min_docs(spark: SparkSession, sf: str) -> DataFrame:
    """Terms that are left at each node when those of fewer than three documents are dropped early."""
    t = train(tables.tone_tree(spark, sf))
    few = t.labels(0)
    return stats.totals(stats.frequency(t.part_bags(0), few, min_docs=3), few)


def w_compaction(spark: SparkSession, sf: str) -> DataFrame:
    """Rows logged and left after folding; rows written by appending against upserting by key."""
    t = train(tables.tone_tree(spark, sf))
    return maintain.compaction(t.freq, maintain.ingest(t.part_bags(1), t.labels(1))).select("logged", "folded", _r("ratio"), "appended", "rewritten")


def w_upsert(spark: SparkSession, sf: str) -> DataFrame:
    """Counters of parts 0 and 1 by upserting part 1 into the table of part 0."""
    t = train(tables.tone_tree(spark, sf))
    return maintain.upsert(t.freq, maintain.ingest(t.part_bags(1), t.labels(1))).select("node", "term", "smc", "snc", _r("sf1", 9), _r("sf2", 9))


def w_model_store(spark: SparkSession, sf: str) -> DataFrame:
    """One node's model read back from the store alone."""
    t = train(tables.tone_tree(spark, sf))
    path = shared_path(spark, "model")
    tables.save_model(t.model(take_features(t.scores, K)).records, path)
    flat = tables.load_model(spark, path, ["/en"]).select("parent", "term", F.explode("kids").alias("x"))
    return flat.select("parent", "term", F.col("x.child").alias("child"), F.col("x.smc").alias("smc"), F.col("x.snc").alias("snc"))


def w_link_terms(spark: SparkSession, sf: str) -> DataFrame:
    """Words of each page's links."""
    return tables.link_terms(tables.table(spark, sf, "pages")).groupBy("doc_id", "term").agg(F.count(F.lit(1)).alias("n"))


def w_web_domains(spark: SparkSession, sf: str) -> DataFrame:
    """Totals of the pages' tree by top domain and host."""
    c = written(tables.domain_tree(spark, sf), "domains")
    labels = c.select("doc_id", "node")
    return stats.totals(stats.frequency(stats.bag(c), labels), labels)


def w_contrast_brands(spark: SparkSession, sf: str) -> DataFrame:
    """Two owners' parts by the words of their names."""
    parts = tables.table(spark, sf, "part").select(F.col("p_partkey").cast("bigint").alias("doc_id"), F.col("p_name").alias("text"), "p_brand")
    brand = lambda b: parts.where(F.col("p_brand") == b).select("doc_id")
    return signatures.contrast(written(stats.bag(parts), "bags"), brand("Brand#11"), brand("Brand#12"), 10).select("set_id", "pos", "term", _r("fi"))


def w_stop_list(spark: SparkSession, sf: str) -> DataFrame:
    """Recall with one stop list for all topics: the root's 50 most frequent words left out, no other selection."""
    t = train(tables.tone_tree(spark, sf))
    common = t.freq.where(F.col("node") == ROOT).orderBy(F.desc("snc"), "term").limit(50).select("term")
    m = t.model(t.scores.join(F.broadcast(common), "term", "left_anti"))  # 50 words
    return measures.micro_recall(_judged(t, router.classify(t.part_bags(2), t.labels(2), m))).select("name", _r("value"), "n")


def _classify_by(method: str):
    def query(spark: SparkSession, sf: str) -> DataFrame:
        t = train(tables.tone_tree(spark, sf), method=method)
        return measures.micro_recall(_judged(t, router.classify(t.part_bags(2), t.labels(2), t.model(take_features(t.scores, K))))).select("name", _r("value"), "n")

    query.__doc__ = f"Recall with the first terms by the criterion {method}."
    return query


def w_truncated_svd(spark: SparkSession, sf: str) -> DataFrame:
    """Recall of Gaussians in the leading singular directions of the term-document matrix."""
    from topictree.baselines.latent import svd_gaussian

    t = train(tables.tone_tree(spark, sf))
    return measures.micro_recall(_judged(t, svd_gaussian(t.part_bags(0), t.labels(0), t.part_bags(2))))


def w_time_per_doc(spark: SparkSession, sf: str) -> DataFrame:
    """Milliseconds a test document by the tree and by the flat classifier of as many cells; measured, so no two runs agree."""
    c = written(tables.tone_tree(spark, sf), "tone")
    t, m, _ = _tuned(spark, sf, c)
    cells = router.model_size(m).agg(F.sum("cells")).first()[0] or 0
    f = train(router.flatten(c))
    fm = f.model(take_features(f.scores, router.match_size(f.freq, f.scores, int(cells))))
    rows = []
    for name, x, model in (("tree", t, m), ("flat", f, fm)):
        kept = router.Model(written(model.records, "records"), written(model.kids, "kids"), model.kind)
        docs, n = x.labels(2), x.labels(2).count()
        size = kept.records.agg(F.sum(F.size("kids"))).first()[0] or 0
        rows.append((name, int(size), n, 1000 * measures.timed(router.classify(x.part_bags(2), docs, kept)) / max(n, 1)))
    return spark.createDataFrame(rows, "model string, cells bigint, docs bigint, ms_per_doc double")


def w_limits(spark: SparkSession, sf: str) -> DataFrame:
    _, labels, freq = _counted(spark, sf)
    return stats.check_limits(freq, labels)


def w_dense_sentence(spark: SparkSession, sf: str) -> DataFrame:
    return signatures.dense_sentence(tables.table(spark, sf, "documents"), ["the", "and"]).select("doc_id", "sentence", _r("share"))


def w_lead_snippet(spark: SparkSession, sf: str) -> DataFrame:
    return signatures.lead_snippet(tables.table(spark, sf, "documents"), 10).select("doc_id", "snippet")


def _arrivals(spark: SparkSession, sf: str) -> DataFrame:
    """Labelled documents with their arrival time: the event whose id is theirs."""
    return tables.tone_tree(spark, sf).join(tables.table(spark, sf, "events").select(F.col("event_id").alias("doc_id"), "ts", "user_id").hint("merge"), "doc_id")


def w_topic_counts_window(spark: SparkSession, sf: str) -> DataFrame:
    from topictree.streaming.stream import topic_counts

    return topic_counts(_arrivals(spark, sf).withColumnRenamed("node", "leaf"), width="1 day").select("start", "node", "docs")


def w_topic_of(spark: SparkSession, sf: str) -> DataFrame:
    """Test documents by the column function that classifies on demand; the same as in the plan."""
    from topictree.functions.udfs import topic_of

    c = written(tables.tone_tree(spark, sf), "tone")
    t = train(c)
    f = topic_of(t.model(take_features(t.scores, K)))
    return c.where("part = 2").select("doc_id", f("text").alias("leaf"))


def w_term_ids(spark: SparkSession, sf: str) -> DataFrame:
    """Terms, ids that two of them share, and rows that come back from ids."""
    bags = written(stats.bag(tables.tone_tree(spark, sf)), "bags")
    d = stats.term_dictionary(bags.select("term"))
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    back = stats.decode(stats.encode(bags), d).join(bags.select("doc_id", "term"), ["doc_id", "term"], "left_semi")
    return one(d, "terms").crossJoin(one(stats.collisions(d), "shared")).crossJoin(one(back, "rows"))  # one row each


def w_stratified(spark: SparkSession, sf: str) -> DataFrame:
    """Documents by leaf and part when each leaf gives as many to training and to the choice of cutoffs."""
    return stratified(tables.tone_tree(spark, sf), 10, 6).groupBy("node", "part").agg(F.count(F.lit(1)).alias("docs"))


def w_poisson(spark: SparkSession, sf: str) -> DataFrame:
    """Log probability of each document's count of a word under a Poisson law at its mean rate."""
    bags = written(stats.bag(tables.tone_tree(spark, sf)), "bags")
    rate = bags.where("term = 'the'").agg((F.sum("n") / F.count(F.lit(1))).alias("rate"))
    return bags.where("term = 'the'").crossJoin(F.broadcast(rate)).select("doc_id", "n", F.round(poisson_logpmf(F.col("n"), F.col("rate")), 5).alias("ll"))  # one row


def w_log_likelihood_full(spark: SparkSession, sf: str) -> DataFrame:
    """Log likelihoods with the multinomial coefficient."""
    t = train(tables.tone_tree(spark, sf))
    return router.log_likelihood(t.part_bags(2), t.freq, t.total, full=True).select("doc_id", "node", _r("ll", 4))


def w_topic_sessions(spark: SparkSession, sf: str) -> DataFrame:
    """Runs of arrivals of each topic without a pause of an hour."""
    from topictree.streaming.stream import topic_counts

    return topic_counts(_arrivals(spark, sf).withColumnRenamed("node", "leaf"), session="1 hour").select("start", "node", "docs")


def w_rolling_error(spark: SparkSession, sf: str) -> DataFrame:
    """Error of the root's decisions over a stream of judged documents, kept as state for each node."""
    from topictree.streaming.stream import file_stream, rolling_error, run

    t, _, routed = _routed(spark, sf)
    at, out = shared_path(spark, "judged"), shared_path(spark, "rolling")
    first = lambda c: F.element_at(F.split(c, "/"), 2)
    rows = _judged(t, routed).select(F.concat(F.lit("/"), first(F.col("truth"))).alias("parent"), (F.col("truth") != F.col("judged")).cast("int").alias("wrong"))
    rows.repartition(3).write.parquet(at)
    kind = "parent string, seen bigint, error double"
    spark.createDataFrame([], kind).write.parquet(out)
    stream = rolling_error(file_stream(spark, at, "parent string, wrong int", files_per_batch=1), last=100_000)
    run(stream, lambda batch, number: batch.write.mode("append").parquet(out), mode="update")
    return spark.read.schema(kind).parquet(out).groupBy("parent").agg(F.max("seen").alias("seen"), F.max_by("error", "seen").alias("error")).select("parent", "seen", _r("error"))


def w_stream_train(spark: SparkSession, sf: str) -> DataFrame:
    """Counters from a document stream; the same as from the table."""
    from topictree.streaming.stream import file_stream, train_stream

    path = shared_path(spark, "arrivals")
    rows = tables.tone_tree(spark, sf).select("doc_id", "text", "node")
    rows.repartition(4).write.parquet(path)
    out = train_stream(file_stream(spark, path, rows.schema, files_per_batch=2), shared_path(spark, "stream-log"))
    return out.select("node", "term", "smc", "snc", _r("sf1", 9), _r("sf2", 9))


def w_stream_route(spark: SparkSession, sf: str) -> DataFrame:
    """Topics of test documents that arrive as a stream; the same as in one batch."""
    from topictree.streaming.stream import file_stream, route_stream

    c = written(tables.tone_tree(spark, sf), "tone")
    t = train(c)
    m = t.model(written(take_features(t.scores, K), "features"))
    path = shared_path(spark, "arrivals")
    rows = c.where("part = 2").select("doc_id", "text")
    rows.repartition(2).write.parquet(path)
    return route_stream(file_stream(spark, path, rows.schema, files_per_batch=1), m, shared_path(spark, "routed")).select("doc_id", "leaf", _r("logp", 5))


def w_profiles(spark: SparkSession, sf: str) -> DataFrame:
    a = _arrivals(spark, sf)
    return search.profiles(a.select("user_id", "doc_id"), a.select("doc_id", F.col("node").alias("leaf"))).select("user_id", "node", _r("weight"))


def w_profile_notify(spark: SparkSession, sf: str) -> DataFrame:
    """Users to tell of documents that carry a topic of their profile."""
    a = written(_arrivals(spark, sf).select("doc_id", "node", "part", "user_id"), "arrivals")
    early, late = a.where("part <> 2"), a.where("part = 2")
    wanted = search.profiles(early.select("user_id", "doc_id"), early.select("doc_id", F.col("node").alias("leaf")), min_weight=0.5)
    return search.notify(late.select("doc_id", F.col("node").alias("leaf")), wanted)


def w_recommend(spark: SparkSession, sf: str) -> DataFrame:
    a = _arrivals(spark, sf)
    p = search.profiles(a.select("user_id", "doc_id"), a.select("doc_id", F.col("node").alias("leaf")))
    return search.recommend(p).select("user_id", "node", _r("score"), "pos")


def w_bin_results(spark: SparkSession, sf: str) -> DataFrame:
    """A keyword result list binned in the tree by classifying it."""
    t, _, routed = _routed(spark, sf)
    return search.bin_results(search.search(t.part_bags(2), ["the"]), routed)


def w_topic_rollup(spark: SparkSession, sf: str) -> DataFrame:
    """Documents by language, tone and source with all subtotals."""
    rows = tables.table(spark, sf, "documents").join(tables.table(spark, sf, "labels"), "doc_id")
    return rows.withColumn("toxic", F.col("toxic").cast("string")).rollup("lang", "toxic", "source").agg(F.count(F.lit(1)).alias("docs"))


QUERIES = {k: v for k, v in list(globals().items()) if k.startswith("w_")} | {
    "w_greedy": _way("greedy"), "w_beam": _way("beam"), "w_best_first": _way("best_first"), "w_confident": _way("confident"), "w_deep_best_leaf": _way("best_leaf"),
    "w_classify_freq": _classify_by("freq"), "w_classify_mi": _classify_by("mi"), "w_classify_chi2": _classify_by("chi2"),
    "w_features_mi": _criterion("mi"), "w_features_chi2": _criterion("chi2"), "w_features_freq": _criterion("freq"),
}
