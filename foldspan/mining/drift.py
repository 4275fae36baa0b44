"""Classifiers for streams whose concept changes, learned chunk by chunk.

'static' learns once from the first chunk.  'window' keeps the counts of the last chunks: the newest is added and the
one that falls out is taken off again, as a window aggregate does.  'ensemble' keeps one tree for each of the last chunks
and weighs it by how much better than chance it is on the newest chunk; members that are no better are dropped.
Every chunk is predicted before it is learned from.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from foldspan.mining.tree import grow_tree, label_leaves, predict
from foldspan.operators.spec import SpecError
from foldspan.plans.fixpoint import cut


@dataclass
class DriftClassifier:
    features: list[str]
    label: str
    mode: str = "ensemble"
    members: int = 4
    max_depth: int = 3
    curve: list[dict] = field(default_factory=list)
    _trees: list = field(default_factory=list)
    _counts: DataFrame | None = None
    _kept: list = field(default_factory=list)

    def __post_init__(self):
        if self.mode not in ("static", "window", "ensemble"):
            raise SpecError(f"no mode {self.mode!r}")

    def _counted(self, chunk: DataFrame) -> DataFrame:
        """A chunk as counts of its feature vectors: all that a tree needs, and what can be added and taken off."""
        rows = chunk.select(*[F.coalesce(F.col(f).cast("string"), F.lit("(null)")).alias(f) for f in self.features], F.col(self.label).cast("long").alias(self.label))
        return rows.groupBy(*self.features, self.label).agg(F.count(F.lit(1)).alias("n"))

    def _learn(self, counts: DataFrame):
        rows = counts.where("n > 0").withColumn("copy__", F.explode(F.sequence(F.lit(1), F.col("n").cast("int")))).drop("copy__", "n")
        rows = cut(rows)
        splits = cut(grow_tree(rows, self.features, self.label, "compressed", self.max_depth))
        return splits, cut(label_leaves(rows, splits, self.features, self.label))

    def _errors(self, counts: DataFrame, trees: list) -> list[float]:
        """Share of a chunk each tree gets wrong."""
        out = []
        for splits, leaves, *_ in trees:
            got = predict(counts, splits, leaves, self.features)
            wrong = got.agg(F.sum(F.when(F.coalesce("predicted", F.lit(0)) != F.col(self.label), F.col("n")).otherwise(0)), F.sum("n")).first()
            out.append((wrong[0] or 0) / (wrong[1] or 1))
        return out

    def take(self, number: int, chunk: DataFrame) -> dict:
        """Predict a chunk, note the accuracy, then learn from it.  Usable as a foreachBatch function."""
        counts = cut(self._counted(chunk))
        total = counts.agg(F.sum("n")).first()[0] or 0
        if not total:
            return {}
        right = None
        if self._trees:
            votes = counts
            for i, (splits, leaves, weight) in enumerate(self._trees):
                votes = predict(votes, splits, leaves, self.features).withColumn(f"v{i}__", (F.coalesce("predicted", F.lit(0)) * 2 - 1) * F.lit(weight)).drop("predicted")
            names = [f"v{i}__" for i in range(len(self._trees))]
            said = (sum((F.col(n) for n in names[1:]), F.col(names[0])) >= 0).cast("int")
            right = votes.agg(F.sum(F.when(said == F.col(self.label), F.col("n")).otherwise(0))).first()[0] / total
        row = {"chunk": number, "rows": total, "mode": self.mode, "members": len(self._trees), "accuracy": right}
        self.curve.append(row)
        if self.mode == "static":
            if not self._trees:
                self._trees = [(*self._learn(counts), 1.0)]
        elif self.mode == "window":
            signed = counts
            self._kept.append(counts)
            if self._counts is not None:
                signed = self._counts.unionByName(counts)
            if len(self._kept) > self.members:
                signed = signed.unionByName(self._kept.pop(0).withColumn("n", -F.col("n")))
            self._counts = cut(signed.groupBy(*self.features, self.label).agg(F.sum("n").alias("n")).where("n <> 0"))
            self._trees = [(*self._learn(self._counts), 1.0)]
        else:
            yes = counts.where(F.col(self.label) == 1).agg(F.sum("n")).first()[0] or 0
            chance = 2 * (yes / total) * (1 - yes / total)
            weights = [chance - e for e in self._errors(counts, self._trees)]
            kept = [(s, t, w) for (s, t, _), w in zip(self._trees, weights, strict=True) if w > 0]
            kept = sorted(kept, key=lambda m: -m[2])[: self.members - 1]
            self._trees = [*kept, (*self._learn(counts), max(chance, 1e-6))]
        return row
