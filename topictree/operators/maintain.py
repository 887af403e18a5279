"""Changes to a trained tree by signed counters: add, retract, relabel, re-graft; when to fold the log."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from topictree.functions.columns import ROOT, ancestors, parent_of
from topictree.operators.stats import fold, frequency

MEASURES = ("smc", "snc", "sf1", "sf2")


def ingest(bags: DataFrame, labels: DataFrame) -> DataFrame:
    """Log rows of new documents: positive counters at each node of their path."""
    return frequency(bags, labels)


def negative(rows: DataFrame) -> DataFrame:
    return rows.select("node", "term", *[(-F.col(c)).alias(c) for c in MEASURES])


def retract(bags: DataFrame, labels: DataFrame, trained: DataFrame | None = None) -> DataFrame:
    """Log rows that take documents out; ``trained`` (doc_id) guards against taking out what was never in."""
    if trained is not None:
        bags, labels = bags.join(trained, "doc_id", "left_semi"), labels.join(trained, "doc_id", "left_semi")
    return negative(frequency(bags, labels))


def relabel(bags: DataFrame, old: DataFrame, new: DataFrame) -> DataFrame:
    """Log rows that move documents between labels; nodes above both get none."""
    up = lambda d: d.select("doc_id", F.explode(ancestors(F.col("node"))).alias("node")).distinct()
    a, b = up(old), up(new)
    gone, come = a.join(b, ["doc_id", "node"], "left_anti").withColumn("sign", F.lit(-1)), b.join(a, ["doc_id", "node"], "left_anti").withColumn("sign", F.lit(1))
    rows = bags.join(gone.unionByName(come), "doc_id")
    return fold(rows.select("node", "term", F.col("sign").cast("bigint").alias("smc"), (F.col("sign") * F.col("n")).alias("snc"), (F.col("sign") * F.col("frac")).alias("sf1"), (F.col("sign") * F.col("frac") * F.col("frac")).alias("sf2")))


def moved(node: Column, subtree: str, new_parent: str) -> Column:
    """The path of a node after its subtree was grafted elsewhere."""
    name = subtree.rsplit("/", 1)[1]
    target = ("" if new_parent == ROOT else new_parent) + "/" + name
    return F.when((node == subtree) | node.startswith(subtree + "/"), F.concat(F.lit(target), F.substring(node, len(subtree) + 1, 1 << 20))).otherwise(node)


def regraft(freq: DataFrame, subtree: str, new_parent: str) -> DataFrame:
    """The counters after moving a subtree: only nodes strictly below the common ancestor change, and no text is read."""
    steps = lambda n: [] if n == ROOT else ["/" + "/".join(n.strip("/").split("/")[: k + 1]) for k in range(len(n.strip("/").split("/")))]
    old_up, new_up = steps(subtree)[:-1], steps(new_parent)
    lose, gain = [n for n in old_up if n not in new_up], [n for n in new_up if n not in old_up]
    own = freq.where(F.col("node") == subtree)
    out = freq.withColumn("node", moved(F.col("node"), subtree, new_parent)).select("node", "term", *MEASURES)
    for n, rows in [*((n, negative(own)) for n in lose), *((n, own.select("node", "term", *MEASURES)) for n in gain)]:
        out = out.unionByName(rows.withColumn("node", F.lit(n)))
    return fold(out)


def upsert(table: DataFrame, log: DataFrame) -> DataFrame:
    """The table with a log's rows added by key: what an index would do in place, as a join; the same as append and fold."""
    change = fold(log).select("node", "term", *[F.col(c).alias(f"d_{c}") for c in MEASURES])
    rows = table.join(change, ["node", "term"], "full")
    return rows.select("node", "term", *[(F.coalesce(c, F.lit(0)) + F.coalesce(f"d_{c}", F.lit(0))).alias(c) for c in MEASURES]).where("smc <> 0")


def compaction(table: DataFrame, log: DataFrame) -> DataFrame:
    """(logged, folded, ratio, appended, rewritten): rows before and after folding, and rows written by appending against upserting."""
    count = lambda d, name: d.agg(F.count(F.lit(1)).alias(name))
    one = count(table.select("node").unionByName(log.select("node")), "logged").crossJoin(count(fold(table.unionByName(log)), "folded")).crossJoin(count(log, "appended"))  # one row each
    return one.select("logged", "folded", (F.col("folded") / F.col("logged")).alias("ratio"), "appended", F.col("folded").alias("rewritten"))


@dataclass
class CompactionPolicy:
    """Whether to fold the log now or train on: n log n sort costs against a bound on rows.

    ``ratio`` is the share of rows that folding leaves, learned from earlier folds.
    """

    max_rows: int = 1_000_000_000
    ratio: float = 0.3
    sort_cost: float = 1.0
    train_cost: float = 0.1

    def cost(self, rows: float) -> float:
        return self.sort_cost * rows * math.log2(max(rows, 2))

    def should_fold(self, compacted: int, logged: int, expected: int) -> bool:
        """compacted: rows folded so far; logged: rows since; expected: rows still to come."""
        now = compacted + logged
        if now + expected > self.max_rows:
            return True
        after = self.ratio * now
        early = self.cost(now) + self.cost(after + expected)
        late = self.cost(now + expected) + self.train_cost * logged
        return early < late

    def learn(self, before: int, after: int, weight: float = 0.5) -> None:
        if before:
            self.ratio = (1 - weight) * self.ratio + weight * after / before


def should_refresh(old: DataFrame, new: DataFrame, top: int = 100, churn: float = 0.2) -> DataFrame:
    """(parent, kept, refresh): share of the old first terms that are still among the first."""
    a, b = old.where(F.col("rank") <= top), new.where(F.col("rank") <= top)
    both = a.join(b.select("parent", "term"), ["parent", "term"], "left_semi").groupBy("parent").agg(F.count(F.lit(1)).alias("both"))
    return a.groupBy("parent").agg(F.count(F.lit(1)).alias("n")).join(both, "parent", "left").select("parent", (F.coalesce("both", F.lit(0)) / F.col("n")).alias("kept"), (F.coalesce("both", F.lit(0)) / F.col("n") < 1 - churn).alias("refresh"))


def common_ancestor(a: Column, b: Column) -> Column:
    """The deepest node above (or equal to) both."""
    return F.element_at(F.array_intersect(ancestors(a), ancestors(b)), -1)


__all__ = ["CompactionPolicy", "common_ancestor", "compaction", "fold", "ingest", "moved", "negative", "parent_of", "regraft", "relabel", "retract", "should_refresh", "upsert"]
