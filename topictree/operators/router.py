"""Naive-Bayes decisions at internal nodes and the ways down the tree.

A child's score is ln prior - N ln(tokens + lexicon) + sum of n ln(1 + snc): the shared middle term
is what absent terms cost, so only listed counters are looked up. Documents without any feature
are decided by the prior alone; nothing is lost in the join.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from topictree.functions.columns import ROOT, ancestors, log_sum_exp, parent_of
from topictree.operators.stats import children, prefix_sums


GRID_NODES = 512  # documents are asked at each node of trees up to this size


@dataclass
class Model:
    """Node model: ``records`` (parent, term, kids: child, smc, snc), ``kids`` with each child's constants."""

    records: DataFrame
    kids: DataFrame
    kind: str = "count"


def prior_of(prior) -> Column:
    if prior == "uniform":
        return F.lit(0.0)
    if isinstance(prior, dict):
        table = F.create_map(*[x for k, v in prior.items() for x in (F.lit(k), F.lit(float(v)))])
        return F.log(F.coalesce(table[F.col("node")], F.lit(1e-300)))
    return F.log(F.col("docs") / F.sum("docs").over(Window.partitionBy("parent")))


def node_models(freq: DataFrame, total: DataFrame, feats: DataFrame, *, kind: str = "count", lexicon: str = "class", prior="docs", alpha: float = 1.0) -> Model:
    """Counters restricted to each parent's features, grouped by (parent, term).

    lexicon: size added to a child's tokens: its own ('class'), its parent's ('parent'), or the
    number of features ('features', tokens counted over features only). alpha is the
    additive constant of the law of succession (1 Laplace's, 0 maximum likelihood).
    """
    below = freq.where(F.col("node") != ROOT).withColumn("parent", parent_of(F.col("node")))
    cells = below.join(feats.select("parent", "term"), ["parent", "term"])
    records = cells.groupBy("parent", "term").agg(F.sort_array(F.collect_list(F.struct(F.col("node").alias("child"), "smc", "snc"))).alias("kids"))
    kids = children(total).where("docs > 0").withColumn("lnprior", prior_of(prior))
    if lexicon == "parent":
        up = total.select(F.col("node").alias("parent"), F.col("lexicon").alias("size"))
        kids = kids.join(F.broadcast(up), "parent")
    elif lexicon == "features":
        own = cells.groupBy("node").agg(F.sum("snc").alias("kept"))
        size = feats.groupBy("parent").agg(F.count(F.lit(1)).alias("size"))
        kids = kids.join(F.broadcast(own), "node", "left").join(F.broadcast(size), "parent", "left").withColumn("tokens", F.coalesce("kept", F.lit(0))).withColumn("size", F.coalesce("size", F.lit(0)))
    else:
        kids = kids.withColumn("size", F.col("lexicon"))
    kids = kids.select("parent", "node", "docs", "lnprior", F.log(F.greatest(F.col("tokens") + alpha * F.col("size"), F.lit(1e-300))).alias("lnmass"), F.lit(float(alpha)).alias("alpha"))
    if kind == "presence":
        each = records.select("parent", "term", F.explode("kids").alias("x")).select("parent", F.col("x.child").alias("node"), F.col("x.smc").alias("smc"))
        count = feats.groupBy("parent").agg(F.count(F.lit(1)).alias("features"))
        here = each.join(F.broadcast(kids.select("node", "docs")), "node").groupBy("node").agg(F.sum(F.log((1 + F.col("docs") - F.col("smc")) / (2 + F.col("docs")))).alias("listed"), F.count(F.lit(1)).alias("cells"))
        kids = kids.join(F.broadcast(count), "parent", "left").join(F.broadcast(here), "node", "left")
        absent = (F.coalesce("features", F.lit(0)) - F.coalesce("cells", F.lit(0))) * F.log((1 + F.col("docs")) / (2 + F.col("docs")))
        kids = kids.withColumn("base", F.coalesce("listed", F.lit(0.0)) + absent).drop("features", "listed", "cells")
    return Model(records, kids, kind)


def model_size(model: Model) -> DataFrame:
    """Stored (child, term) cells for each parent."""
    return model.records.groupBy("parent").agg(F.sum(F.size("kids")).alias("cells"), F.count(F.lit(1)).alias("features"))


def edges(bags: DataFrame, docs: DataFrame, model: Model, *, at: DataFrame | None = None, layout: str = "grouped") -> DataFrame:
    """(doc_id, parent, child, logp) at all internal nodes, or at those of ``at`` (doc_id, parent).

    layout 'grouped' looks one record up for each (document, parent, term) and unfolds its
    children; 'per_child' looks up each child's counter, as a table keyed by child would need.
    """
    kids = model.kids
    if layout == "grouped":
        hits = bags.select("doc_id", "term", "n").join(model.records, "term")
        hits = hits.join(at, ["doc_id", "parent"]) if at is not None else hits
        cells = hits.select("doc_id", "parent", "n", F.explode("kids").alias("x")).select("doc_id", "parent", "n", F.col("x.child").alias("node"), F.col("x.smc").alias("smc"), F.col("x.snc").alias("snc"))
        known = hits
    else:
        flat = model.records.select("parent", "term", F.explode("kids").alias("x")).select("parent", "term", F.col("x.child").alias("node"), F.col("x.smc").alias("smc"), F.col("x.snc").alias("snc"))
        cells = bags.select("doc_id", "term", "n").join(flat, "term")
        known = bags.select("doc_id", "term", "n").join(model.records.select("parent", "term"), "term")
        if at is not None:
            cells, known = cells.join(at, ["doc_id", "parent"]), known.join(at, ["doc_id", "parent"])
    if model.kind == "count":
        listed = cells.join(F.broadcast(kids.select("node", "alpha")), "node").groupBy("doc_id", "parent", "node").agg(F.sum(F.col("n") * F.log((F.col("alpha") + F.col("snc")) / F.greatest("alpha", F.lit(1e-300)))).alias("listed"))
    else:
        odds = F.log((1 + F.col("smc")) / (1 + F.col("docs") - F.col("smc"))) - F.log(F.lit(1.0) / (1 + F.col("docs")))
        listed = cells.join(F.broadcast(kids.select("node", "docs")), "node").groupBy("doc_id", "parent", "node").agg(F.sum(odds).alias("listed"))
    seen = known.groupBy("doc_id", "parent").agg(F.sum("n").alias("seen"), F.count(F.lit(1)).alias("kinds"))
    grid = at if at is not None else docs.select("doc_id").crossJoin(F.broadcast(kids.select("parent").distinct()))  # one row a parent; every document is asked at each
    rows = grid.join(seen, ["doc_id", "parent"], "left").join(F.broadcast(kids), "parent").join(listed, ["doc_id", "parent", "node"], "left")
    n, kinds, listed_ = F.coalesce("seen", F.lit(0)), F.coalesce("kinds", F.lit(0)), F.coalesce("listed", F.lit(0.0))
    if model.kind == "count":
        rows = rows.withColumn("s", F.col("lnprior") - n * (F.col("lnmass") - F.log(F.greatest("alpha", F.lit(1e-300)))) + listed_)
    else:
        rows = rows.withColumn("s", F.col("lnprior") + F.col("base") + kinds * F.log(F.lit(1.0) / (1 + F.col("docs"))) + listed_)
    whole = rows.groupBy("doc_id", "parent").agg(F.collect_list(F.struct("node", "s")).alias("all"))
    whole = whole.withColumn("z", log_sum_exp(F.col("all.s")))
    return whole.select("doc_id", "parent", F.explode("all").alias("x"), "z").select("doc_id", "parent", F.col("x.node").alias("child"), (F.col("x.s") - F.col("z")).alias("logp"))


def leaves_of(kids: DataFrame) -> DataFrame:
    """(leaf, node): each leaf with the nodes of its path below the root."""
    leaf = kids.join(kids.select(F.col("parent").alias("node")).distinct(), "node", "left_anti").select(F.col("node").alias("leaf"))
    return leaf.select("leaf", F.explode(ancestors(F.col("leaf"))).alias("node")).where(F.col("node") != ROOT)


def leaf_scores(edge: DataFrame, model: Model) -> DataFrame:
    """(doc_id, leaf, logp): all leaves of all documents; the table of paths is broadcast."""
    return edge.join(F.broadcast(leaves_of(model.kids)), edge["child"] == F.col("node")).groupBy("doc_id", "leaf").agg(F.sum("logp").alias("logp"))


def best(scored: DataFrame, n: int = 1) -> DataFrame:
    """The n likeliest leaves of each document with their rank; ties by name."""
    w = Window.partitionBy("doc_id").orderBy(F.desc(F.round("logp", 9)), "leaf")
    return scored.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= n)


def classify(bags: DataFrame, docs: DataFrame, model: Model, how: str = "best_leaf", *, beam: int = 2, min_prob: float = 0.0, tau: float = 0.5, depth: int = 16, layout: str = "grouped") -> DataFrame:
    """(doc_id, leaf, logp).

    best_leaf: least-cost path over the whole tree; beyond ``GRID_NODES`` nodes it is found by best_first,
    which opens few of them. greedy: the best child at each level. beam: the
    ``beam`` best nodes of each level and those above ``min_prob``. best_first: levels are
    searched only below nodes that still beat the best leaf found; the same answer as best_leaf.
    confident: greedy, but a document stays at a node where no child reaches ``tau``.
    """
    if how == "best_leaf" and model.kids.count() > GRID_NODES:
        how = "best_first"
    if how == "best_leaf":
        return best(leaf_scores(edges(bags, docs, model, layout=layout), model)).select("doc_id", "leaf", "logp")
    from topictree.session import written

    inner = F.broadcast(model.kids.select("parent").distinct())
    front = docs.select("doc_id", F.lit(ROOT).alias("node"), F.lit(0.0).alias("logp"))
    done = None
    for _ in range(depth):
        step = edges(bags, docs, model, at=front.join(inner, front["node"] == inner["parent"]).select("doc_id", "parent"), layout=layout)
        step = step.join(front.select("doc_id", F.col("node").alias("parent"), F.col("logp").alias("above")), ["doc_id", "parent"]).select("doc_id", "parent", F.col("child").alias("node"), (F.col("logp") + F.col("above")).alias("logp"), F.col("logp").alias("own"))
        order = Window.partitionBy("doc_id").orderBy(F.desc(F.round("logp", 9)), "node")
        if how in ("greedy", "confident"):
            step = step.withColumn("rank", F.row_number().over(order)).where("rank = 1")
            if how == "confident":
                stop = written(front.join(step.where(F.exp("own") < tau).select("doc_id"), "doc_id", "left_semi").select("doc_id", F.col("node").alias("leaf"), "logp"), "router-stop")
                done = stop if done is None else done.unionByName(stop)
                step = step.where(F.exp("own") >= tau)
        elif how == "beam":
            step = step.withColumn("rank", F.row_number().over(order)).where((F.col("rank") <= beam) & (F.exp("logp") >= min_prob))
        step = written(step.select("doc_id", "node", "logp"), "router-level")
        ends = step.join(inner, step["node"] == inner["parent"], "left_anti").select("doc_id", F.col("node").alias("leaf"), "logp")
        done = ends if done is None else done.unionByName(ends)
        front = step.join(inner, step["node"] == inner["parent"], "left_semi")
        if how == "best_first":
            reached = done.groupBy("doc_id").agg(F.max("logp").alias("reached"))
            front = front.join(reached, "doc_id", "left").where(F.col("reached").isNull() | (F.col("logp") > F.col("reached"))).drop("reached")
        front = written(front, "router-front")
        if not front.limit(1).count():
            break
    return done if how == "beam" and beam > 1 else best(done).select("doc_id", "leaf", "logp")


def flatten(labels: DataFrame) -> DataFrame:
    """Leaves directly under the root: the flat classifier's tree."""
    return labels.withColumn("node", F.concat(F.lit("/"), F.regexp_replace(F.regexp_replace("node", "^/", ""), "/", "+")))


def unflatten(scored: DataFrame, column: str = "leaf") -> DataFrame:
    return scored.withColumn(column, F.regexp_replace(column, r"\+", "/"))


def match_size(freq: DataFrame, scores: DataFrame, target: int) -> DataFrame:
    """(parent, k_star): the longest common prefix length whose models hold at most ``target`` cells."""
    cells = freq.where(F.col("node") != ROOT).withColumn("parent", parent_of(F.col("node"))).groupBy("parent", "term").agg(F.count(F.lit(1)).alias("cells"))
    by_rank = scores.join(cells, ["parent", "term"]).groupBy("rank").agg(F.sum("cells").alias("cells"))
    upto = prefix_sums(by_rank, [], "rank", "cells", "all")
    k = upto.where(F.col("all") <= target).agg(F.coalesce(F.max("rank"), F.lit(0)).alias("k_star"))
    return scores.select("parent").distinct().crossJoin(F.broadcast(k))  # one row


def budget_split(curve: DataFrame, freq: DataFrame, scores: DataFrame, budget: int, *, steps: int = 24) -> DataFrame:
    """(parent, k_star, errors, cells): prefix lengths that share a budget of cells among the nodes.

    Each node takes the k of least errors + price x cells; the price is the smallest of 2**-steps .. 1
    (and 0) at which all nodes together keep within the budget. All prices are tried at once.
    """
    per = freq.where(F.col("node") != ROOT).withColumn("parent", parent_of(F.col("node"))).groupBy("parent", "term").agg(F.count(F.lit(1)).alias("cells"))
    upto = prefix_sums(scores.join(per, ["parent", "term"]).select("parent", "rank", "cells"), ["parent"], "rank", "cells", "all")
    at = curve.join(upto.select("parent", F.col("rank").alias("k"), F.col("all").alias("cells")), ["parent", "k"], "left").fillna(0, ["cells"])  # k = 0 has none
    prices = F.array(F.lit(0.0), *[F.lit(2.0**-x) for x in range(steps, -1, -1)])
    cost = F.col("errors") + F.col("price") * F.col("cells")
    own = at.withColumn("price", F.explode(prices)).groupBy("price", "parent").agg(F.min_by(F.struct("k", "errors", "cells"), F.struct(cost, "k")).alias("b"))
    fits = own.groupBy("price").agg(F.sum("b.cells").alias("all")).where(F.col("all") <= budget).agg(F.min("price").alias("price"))
    return own.join(F.broadcast(fits), "price").select("parent", F.col("b.k").alias("k_star"), F.col("b.errors").alias("errors"), F.col("b.cells").alias("cells"))  # one row


def log_likelihood(bags: DataFrame, freq: DataFrame, total: DataFrame, *, full: bool = False) -> DataFrame:
    """(doc_id, node, ll): ln Pr[document | node] under the count model, with the multinomial coefficient if ``full``."""
    from topictree.functions.udfs import log_factorial

    t = total.where("docs > 0").select("node", F.log(F.col("tokens") + F.col("lexicon")).alias("lnmass"))
    listed = bags.join(freq.select("node", "term", "snc"), "term").groupBy("doc_id", "node").agg(F.sum(F.col("n") * F.log(1 + F.col("snc"))).alias("listed"))
    sizes = bags.groupBy("doc_id").agg(F.sum("n").alias("size"))
    if full:
        sizes = bags.groupBy("doc_id").agg(F.sum("n").alias("size"), F.sum(log_factorial(F.col("n").cast("double"))).alias("parts")).withColumn("coef", log_factorial(F.col("size").cast("double")) - F.col("parts"))
    else:
        sizes = sizes.withColumn("coef", F.lit(0.0))
    return sizes.crossJoin(F.broadcast(t)).join(listed, ["doc_id", "node"], "left").select("doc_id", "node", (F.col("coef") - F.col("size") * F.col("lnmass") + F.coalesce("listed", F.lit(0.0))).alias("ll"))  # one row a node


def leave_one_out(bags: DataFrame, labels: DataFrame, freq: DataFrame, total: DataFrame, feats: DataFrame) -> DataFrame:
    """(doc_id, parent, child, logp) of training documents without their own counts; features stay as they are."""
    model = node_models(freq, total, feats)
    own = labels.select("doc_id", F.explode(ancestors(F.col("node"))).alias("mine"))
    first = bags.join(freq.where("smc = 1").select(F.col("node").alias("mine"), "term"), "term").join(own, ["doc_id", "mine"]).groupBy("doc_id", "mine").agg(F.count(F.lit(1)).alias("gone"))
    size = bags.groupBy("doc_id").agg(F.sum("n").alias("size"))
    kids = children(total).where("docs > 0")
    grid = own.select("doc_id", F.col("mine").alias("parent")).join(F.broadcast(kids), "parent")
    grid = grid.join(own.withColumnRenamed("mine", "node").withColumn("is_own", F.lit(1)), ["doc_id", "node"], "left").join(first.withColumnRenamed("mine", "node"), ["doc_id", "node"], "left").join(size, "doc_id", "left").fillna(0, ["is_own", "gone", "size"])
    cells = bags.join(model.records, "term").select("doc_id", "parent", "term", "n", F.explode("kids").alias("x")).select("doc_id", "parent", "n", F.col("x.child").alias("node"), F.col("x.snc").alias("snc"))
    listed = cells.join(own.withColumnRenamed("mine", "node").withColumn("is_own", F.lit(1)), ["doc_id", "node"], "left").groupBy("doc_id", "parent", "node").agg(F.sum(F.col("n") * F.log(1 + F.col("snc") - F.coalesce("is_own", F.lit(0)) * F.col("n"))).alias("listed"))
    seen = bags.join(model.records.select("parent", "term"), "term").groupBy("doc_id", "parent").agg(F.sum("n").alias("seen"))
    rows = grid.join(seen, ["doc_id", "parent"], "left").join(listed, ["doc_id", "parent", "node"], "left").withColumn("left", F.col("docs") - F.col("is_own")).where(F.col("left") > 0)
    mass = F.col("tokens") - F.col("is_own") * F.col("size") + F.col("lexicon") - F.col("is_own") * F.col("gone")
    s = F.log("left") - F.coalesce("seen", F.lit(0)) * F.log(F.greatest(mass, F.lit(1))) + F.coalesce("listed", F.lit(0.0))
    whole = rows.withColumn("s", s).groupBy("doc_id", "parent").agg(F.collect_list(F.struct("node", "s")).alias("all")).withColumn("z", log_sum_exp(F.col("all.s")))
    return whole.select("doc_id", "parent", F.explode("all").alias("x"), "z").select("doc_id", "parent", F.col("x.node").alias("child"), (F.col("x.s") - F.col("z")).alias("logp"))
