"""Operator 5: severity of toxicity by cumulative-link ordinal regression.

Grades: 0 not toxic, 1 toxic, 2 toxic with many signs of it. The labels say only
toxic or not, so the second threshold is synthetic: a toxic row is of grade 2 if
it holds at least as many distinct features as the median toxic row that holds
any. Where labels carry a column ``grade`` (0, 1, 2), it is taken instead. All
thresholds share one weight vector: P(grade >= k) is the logistic of the
features' weight minus threshold k, thresholds in order. Expected severity is the
sum of both.

Features are words and their beginnings of three to five letters, present or not,
so a stem learned from a few words meets the others. They are chosen by a likelihood-ratio test on
the labelled sample, which is bounded (SAMPLE rows, by a keyed hash of the id);
the fit runs on the driver over the sample's few chosen features.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

SAMPLE = 12_000  # labelled rows of the fit at most
FEATURES = 4_096  # features of the model at most
MIN_ROWS = 3  # toxic rows that hold a feature, at least
MIN_TEST = 15.0  # of the likelihood-ratio test of a feature
GRADES = 3
EDGES = ".,!?;:\"'()[]|-"
PREFIXES = (5, 4, 3)


class _Forms(dict):
    """Features of each word met, forgotten when too many; with a vocabulary, the numbers of those in it."""

    LIMIT = 100_000

    def __init__(self, vocabulary: dict[str, int] | None = None):
        super().__init__()
        self.vocabulary = vocabulary

    def __missing__(self, word: str) -> tuple:
        if len(self) >= self.LIMIT:
            self.clear()
        bare = word.strip(EDGES)
        forms = [f"={bare}"] + [f"{bare[:k]}*" for k in PREFIXES if len(bare) >= k] if bare else []
        out = self[word] = tuple(forms) if self.vocabulary is None else tuple(self.vocabulary[x] for x in forms if x in self.vocabulary)
        return out


def present(text: str | None, forms: _Forms) -> set:
    return set().union(*filter(None, map(forms.__getitem__, set(text.lower().split())))) if text else set()


@dataclass
class OrdinalModel:
    vocabulary: dict[str, int] = field(default_factory=dict)
    weights: np.ndarray = field(default_factory=lambda: np.zeros(0))
    thresholds: np.ndarray = field(default_factory=lambda: np.full(GRADES - 1, 30.0))
    cut: float = 0.5  # chance of grade 1 or more from which a document goes

    def chances(self, sums: np.ndarray) -> np.ndarray:
        """P(grade >= 1), P(grade >= 2), ... for each weight sum."""
        return 1 / (1 + np.exp(-np.clip(sums[:, None] - self.thresholds[None, :], -500, 500)))


def fit_ordinal(rows: list[list[int]], grades: np.ndarray, features: int, steps: int = 1_000, ridge: float = 1e-6) -> tuple[np.ndarray, np.ndarray]:
    """Weights and ordered thresholds of the least penalised mean log loss (Adam over the whole sample)."""
    n = len(rows)
    at = np.repeat(np.arange(n), [len(x) for x in rows])
    of = np.fromiter((k for x in rows for k in x), np.int64, len(at))
    share = [(grades >= k).mean() for k in range(1, GRADES)]
    logit = [float(np.log(1 / np.clip(p, 1e-4, 1 - 1e-4) - 1)) for p in share]
    parameters = np.zeros(features + GRADES - 1)
    parameters[features] = logit[0]
    parameters[features + 1 :] = np.log(np.maximum(np.diff(logit), 1e-2))
    first, second = np.zeros_like(parameters), np.zeros_like(parameters)
    for step in range(1, steps + 1):
        gaps = np.exp(parameters[features + 1 :])
        thresholds = parameters[features] + np.append(0, np.cumsum(gaps))
        sums = np.bincount(at, parameters[of], n)
        above = 1 / (1 + np.exp(-np.clip(sums[:, None] - thresholds[None, :], -60, 60)))
        ladder = np.concatenate([np.ones((n, 1)), above, np.zeros((n, 1))], 1)
        slopes = np.concatenate([np.zeros((n, 1)), above * (1 - above), np.zeros((n, 1))], 1)
        row = np.arange(n)
        chance = np.maximum(ladder[row, grades] - ladder[row, grades + 1], 1e-12)
        by_sum = -(slopes[row, grades] - slopes[row, grades + 1]) / chance / n
        by_threshold = np.zeros(GRADES - 1)
        for k in range(1, GRADES):
            by_threshold[k - 1] = (slopes[:, k] * ((grades == k).astype(float) - (grades == k - 1)) / chance).sum() / n
        gradient = np.empty_like(parameters)
        gradient[:features] = np.bincount(of, by_sum[at], features) + ridge * parameters[:features]
        gradient[features] = by_threshold.sum()
        gradient[features + 1 :] = np.cumsum(by_threshold[::-1])[::-1][1:] * gaps
        first = 0.9 * first + 0.1 * gradient
        second = 0.999 * second + 0.001 * gradient**2
        parameters -= 0.1 * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-8)
    return parameters[:features], parameters[features] + np.append(0, np.cumsum(np.exp(parameters[features + 1 :])))


def best_cut(chances: np.ndarray, toxic: np.ndarray) -> float:
    """The chance of grade 1 or more that parts the sample with the best F1, midway (in log odds) to the next lower."""
    order = np.argsort(-chances, kind="stable")
    p, hits = chances[order], np.cumsum(toxic[order] > 0)
    ends = np.flatnonzero(np.append(p[1:] != p[:-1], True))  # equal chances fall on one side
    best = ends[np.argmax(2 * hits[ends] / (ends + 1 + (toxic > 0).sum()))]
    high, low = (np.clip(x, 1e-12, 1 - 1e-12) for x in (p[best], p[min(best + 1, len(p) - 1)]))
    middle = (np.log(high / (1 - high)) + np.log(low / (1 - low))) / 2
    return float(1 / (1 + np.exp(-middle)))


def _count_forms(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    forms, clean, toxic = _Forms(), Counter(), Counter()

    def rows():
        names = list(clean.keys() | toxic.keys())
        return pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array([clean[x] for x in names], pa.int64()), pa.array([toxic[x] for x in names], pa.int64())], ["form", "clean", "toxic"])

    for batch in batches:
        for text, grade in zip(batch["text"].to_pylist(), batch["grade"].to_pylist(), strict=True):
            (toxic if grade else clean).update(present(text, forms))
            if len(clean) + len(toxic) > 1_000_000:
                yield rows()
                clean, toxic = Counter(), Counter()
    yield rows()


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> OrdinalModel:
    """The model of labels(doc_id, toxic[, grade]) over docs(doc_id, text).

    Of repeated labels of an id the most toxic counts; a null is no label, and a
    null text has no feature. Texts are read whole. Without a toxic and a clean
    row, an empty table among others, every document gets severity 0.
    """
    scratch = C.Scratch(docs.sparkSession)
    given = "grade" in labels.columns
    grade = F.greatest(F.lit(0), F.least(F.lit(GRADES - 1), F.max("grade"))) if given else (F.max("toxic") > 0).cast("int")
    known = labels.where(f"doc_id is not null and {'grade' if given else 'toxic'} is not null")
    graded = known.groupBy(F.col("doc_id").alias("_id")).agg(grade.cast("int").alias("grade"))
    chosen = graded.orderBy(F.xxhash64(F.lit("toxicity"), "_id"), "_id").limit(sample)
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), F.col("doc_id") == F.col("_id")).select("text", "grade")
    rows = scratch.keep(rows, "labelled")
    sizes = dict(rows.groupBy((F.col("grade") > 0).alias("toxic")).count().toPandas().itertuples(index=False, name=None))
    bad, good = int(sizes.get(True, 0)), int(sizes.get(False, 0))
    if not bad or not good:
        return OrdinalModel()
    forms = rows.mapInArrow(_count_forms, "form string, clean long, toxic long").groupBy("form").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    held = F.col("clean") + F.col("toxic")
    term = lambda seen, due: F.when(seen > 0, seen * F.log(seen / due)).otherwise(0.0)
    total = bad + good
    test = 2 * (
        term(F.col("toxic"), held * bad / total) + term(F.col("clean"), held * good / total) + term(bad - F.col("toxic"), (total - held) * bad / total) + term(good - F.col("clean"), (total - held) * good / total)
    )
    best = forms.where((F.col("toxic") >= MIN_ROWS) & (F.col("toxic") * good > F.col("clean") * bad)).withColumn("test", test).where(F.col("test") >= MIN_TEST)
    names = [r.form for r in best.orderBy(F.desc("test"), "form").limit(FEATURES).select("form").collect()]
    if not names:
        return OrdinalModel()
    vocabulary = {x: k for k, x in enumerate(names)}

    def sparse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = _Forms(vocabulary)
        for batch in batches:
            found = [sorted(present(x, own)) for x in batch["text"].to_pylist()]
            yield pa.RecordBatch.from_arrays([batch["grade"], pa.array(found, pa.list_(pa.int32()))], ["grade", "found"])

    # At most SAMPLE rows of at most FEATURES small numbers.
    taken = sorted((r.grade, list(r.found)) for r in rows.mapInArrow(sparse, "grade int, found array<int>").collect())
    found, toxic, signs = [x for _, x in taken], np.array([g for g, _ in taken]), np.array([len(x) for _, x in taken])
    held = signs[(toxic > 0) & (signs > 0)]
    many = max(2, float(np.median(held))) if len(held) else 2
    weights, thresholds = fit_ordinal(found, toxic if given else toxic + ((toxic > 0) & (signs >= many)), len(names))
    model = OrdinalModel(vocabulary, weights, thresholds)
    model.cut = best_cut(model.chances(np.array([weights[x].sum() for x in found]))[:, 0], toxic)
    return model


def _judge(shared):
    """Adds severity, p_toxic and p_severe behind the columns of a batch whose texts stand in the last."""

    def run(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        model, forms = shared.value, _forms_of(shared)
        sums = np.array([sum(model.weights[k] for k in sorted(present(x, forms))) for x in texts], float)
        chances = model.chances(sums)
        return chances, chances.sum(1)

    return run


_held: dict = {}


def _forms_of(shared) -> _Forms:
    if _held.get("of") is not shared.value:
        _held.update(of=shared.value, forms=_Forms(shared.value.vocabulary))
    return _held["forms"]


SCORED = "doc_id long, severity double, p_toxic double, p_severe double, grade int, rejected boolean"


def score(docs: DataFrame, model: OrdinalModel, reject: float | None = None) -> DataFrame:
    """doc_id, expected severity, chances, likeliest grade and rejected of every row.

    A null or empty text has no feature and is judged by the thresholds alone; a
    text is read whole, whatever its length. Repeated rows are judged alike; an
    empty table gives an empty result; other columns are ignored.
    """
    shared, reject = docs.sparkSession.sparkContext.broadcast(model), model.cut if reject is None else reject
    judge = _judge(shared)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            chances, severity = judge(batch["text"].to_pylist())
            ladder = np.concatenate([np.ones((len(chances), 1)), chances, np.zeros((len(chances), 1))], 1)
            grade = (ladder[:, :-1] - ladder[:, 1:]).argmax(1).astype(np.int32)
            yield pa.RecordBatch.from_arrays(
                [batch["doc_id"], pa.array(severity), pa.array(chances[:, 0].copy()), pa.array(chances[:, -1].copy()), pa.array(grade), pa.array(chances[:, 0] >= reject)],
                [x.split()[0] for x in SCORED.split(", ")],
            )
        _held.clear()  # the worker may go on to other stages
        C.let_go()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, SCORED)


def keep_clean(docs: DataFrame, model: OrdinalModel, reject: float | None = None) -> DataFrame:
    """The documents that aren't rejected, with all their columns, whatever their names; nulls and repeats as in score."""
    shared, names = docs.sparkSession.sparkContext.broadcast(model), docs.columns
    judge, at, reject = _judge(shared), docs.columns.index("text"), model.cut if reject is None else reject

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            chances, _ = judge(batch.column(at).to_pylist())
            yield batch.filter(pa.array(chances[:, 0] < reject))
        _held.clear()
        C.let_go()

    given = docs.toDF(*[f"c{k}" for k in range(len(names))])
    return given.mapInArrow(run, given.schema).toDF(*names)


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the documents that the model doesn't reject, as keep_clean gives them; the model is of these documents and the folder's labels."""
    return keep_clean(docs, train(docs, C.table(spark, sf_dir, "labels")))


def op5_ordinal_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents")
    return score(docs, train(docs, C.table(spark, sf_dir, "labels")))
