"""The training plan: corpus to bags, counters, scores and models, with the expensive steps written once."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topictree.functions.columns import fold_of
from topictree.operators.discriminants import discriminants, rank_parts
from topictree.operators.router import Model, node_models
from topictree.operators.stats import bag, frequency, totals
from topictree.session import written


@dataclass
class Trained:
    """Bags of all documents; counters, totals and ranked terms of part 0."""

    corpus: DataFrame
    bags: DataFrame
    freq: DataFrame
    total: DataFrame
    scores: DataFrame

    def labels(self, part: int | None = None) -> DataFrame:
        rows = self.corpus if part is None else self.corpus.where(F.col("part") == part)
        return rows.select("doc_id", "node")

    def part_bags(self, part: int) -> DataFrame:
        return self.bags.where(F.col("part") == part)

    def model(self, feats: DataFrame, **how) -> Model:
        return node_models(self.freq, self.total, feats, **how)


def train(corpus: DataFrame, *, labels: DataFrame | None = None, method: str = "scatter", min_docs: int = 1, many: bool = False, parts: tuple[int, ...] = (0,), **how) -> Trained:
    """corpus: doc_id, text, node, part. Counters come from the documents of ``parts``."""
    rows = corpus.select("doc_id", "node", "part") if "node" in corpus.columns else corpus.select("doc_id", "part")
    bags = written(bag(corpus, **how).withColumn("part", fold_of(F.col("doc_id"), 3)), "bags")
    rows = written(rows, "labels")
    own = (labels if labels is not None else rows.select("doc_id", "node")).join(rows.where(F.col("part").isin(*parts)).select("doc_id"), "doc_id")
    freq = written(frequency(bags.where(F.col("part").isin(*parts)), own, many=many), "frequency")
    total = written(totals(freq, own), "totals")
    scores = written(discriminants(freq, total, method, min_docs=min_docs, parts=rank_parts(total)), "scores")
    return Trained(rows, bags, freq, total, scores)


def stratified(corpus: DataFrame, train: int, held: int) -> DataFrame:
    """Parts by leaf: the first ``train`` documents by hash train, the next ``held`` are held out, the rest test."""
    from pyspark.sql import Window

    k = F.row_number().over(Window.partitionBy("node").orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id"))
    return corpus.withColumn("k", k).withColumn("part", F.when(F.col("k") <= train, 0).when(F.col("k") <= train + held, 1).otherwise(2).cast("bigint")).drop("k")


def cross_validated(corpus: DataFrame, grid: list[int], folds: int = 3) -> DataFrame:
    """(parent, k, errors, held_out) at the lengths of ``grid``, each document held out once and trained on otherwise."""
    from topictree.operators.cutoff import cutoff_curve, mean_curve

    bags, labels = written(bag(corpus), "bags"), written(corpus.select("doc_id", "node"), "labels")
    fold, curves = fold_of(F.concat(F.lit("cv-"), F.col("doc_id").cast("string")), folds), []
    for k in range(folds):
        own, held = labels.where(fold != k), labels.where(fold == k)
        freq = written(frequency(bags.where(fold != k), own), "fold-frequency")
        total = written(totals(freq, own), "fold-totals")
        curves.append(written(cutoff_curve(bags.where(fold == k), held, discriminants(freq, total, parts=rank_parts(total)), freq, total), "fold-curve"))
    return mean_curve(curves, grid)
