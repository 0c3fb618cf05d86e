"""Toxicity by non-negative positive-unlabelled learning, in numpy.

Training sees confirmed toxic examples and unlabelled texts, no confirmed clean ones.  With
class prior p and losses l+ and l-, the risk is p R+(l+) + max(0, Ru(l-) - p R+(l-)): the
share of toxic texts among the unlabelled ones is taken out, and where an over-fitted model
makes that difference negative, the step goes the other way instead.  The prior is the share
of ones among the label rows that may be learned from.

Features of a text: its words and their beginnings of four to seven letters, each by how dense it
is (occurrences in a hundred words, one at most, so that a stray word in a long text weighs little).
The model is linear over a bounded vocabulary (features denser among the toxic examples),
fitted by proximal gradient steps with a lasso term.  The features of a word are worked
out once a worker and remembered.

Both samples are bounded by parameters and drawn by a hash of doc_id.  Defined results:
null and empty texts get the score of the intercept; without toxic examples or any text to
learn from every score is the prior (0 if there is none); null labels are ignored; repeated
rows get equal scores; ties among features go by their text; very long texts are read whole,
with the memory of their distinct words; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..scratch import Scratch

#: Most toxic examples and unlabelled texts that a fit reads.
TOXIC_ROWS, UNLABELLED_ROWS = 2_000, 6_000
MOST_FEATURES = 600
MEMORY = 100_000
#: Marks of hashed features, and characters of the longest feature.
SLOTS, LONGEST_FEATURE = 1 << 20, 64
WORD = re.compile(r"[^\W\d_]+")
BEGINNINGS = (4, 5, 6, 7)


def word_features(word: str) -> list[str]:
    return [word, *[word[:k] + "*" for k in BEGINNINGS if len(word) > k]]


def densities(text: str | None, weights: dict | None = None, known: dict | None = None) -> dict[str, float]:
    """Density of each feature (of those in ``weights``, if given); ``known`` remembers words."""
    words = (text or "").lower().split()
    counts: dict[str, int] = {}
    for w, n in Counter(words).items():
        got = known.get(w) if known is not None else None
        if got is None:
            got = tuple(f for x in WORD.findall(w) for f in word_features(x) if weights is None or f in weights)
            if known is not None:
                if len(known) >= MEMORY:
                    known.clear()
                known[w] = got
        for f in got:
            counts[f] = counts.get(f, 0) + n
    return {f: min(1.0, 100.0 * n / len(words)) for f, n in counts.items()}


@dataclass
class ToxicModel:
    intercept: float
    weights: dict[str, float]

    def scorer(self):
        """Scores one text."""
        known: dict[str, tuple[str, ...]] = {}

        def score(text: str | None) -> float:
            z = self.intercept + math.fsum(self.weights[f] * d for f, d in densities(text, self.weights, known).items())
            return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))

        return score


def nn_pu_fit(x: np.ndarray, toxic: np.ndarray, prior: float, steps: int = 400, rate: float = 0.1, penalty: float = 2e-4) -> tuple[float, np.ndarray]:
    """Adam on the non-negative risk with logistic loss; a lasso step after each."""
    x = np.asarray(x, dtype=np.float32)  # one type throughout: no copies in the products
    pos, unl, m = x[toxic], x[~toxic], x.shape[1]
    w, b = np.zeros(m, dtype=np.float32), math.log(prior / (1 - prior))
    first, second = np.zeros(m + 1), np.zeros(m + 1)
    for t in range(1, steps + 1):
        sp = 1 / (1 + np.exp(-(pos @ w + np.float32(b)).astype(np.float64)))
        su = 1 / (1 + np.exp(-(unl @ w + np.float32(b)).astype(np.float64)))
        # mean loss of calling them clean: -log(1 - s)
        clean_risk = -np.log1p(-np.minimum(su, 1 - 1e-12)).mean() + prior * np.log1p(-np.minimum(sp, 1 - 1e-12)).mean()
        gu, gp = su / len(unl), -prior * sp / len(pos)
        if clean_risk >= 0:
            dp, du = prior * (sp - 1) / len(pos) + gp, gu
        else:
            dp, du = -gp, -gu
        g = np.concatenate([dp.astype(np.float32) @ pos + du.astype(np.float32) @ unl, [dp.sum() + du.sum()]])
        first = 0.9 * first + 0.1 * g
        second = 0.999 * second + 0.001 * g * g
        step = rate * (first / (1 - 0.9**t)) / (np.sqrt(second / (1 - 0.999**t)) + 1e-8)
        w = w - step[:-1].astype(np.float32)
        w = np.sign(w) * np.maximum(np.abs(w) - np.float32(rate * penalty * 10), 0)
        b -= float(step[-1])
    return b, w


def _slot(feature: str) -> int:
    return zlib.crc32(feature.encode("utf-8", "surrogatepass")) & (SLOTS - 1)


def _feature_sums(texts: DataFrame, wanted: np.ndarray | None = None) -> DataFrame:
    """(feature, met, density): in how many texts each feature is, and its densities added up.

    ``wanted``: marks of hashed features; others are left out.  Arrow batches are added up where they are.
    """

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            met: dict[str, list] = {}
            known: dict[str, tuple[str, ...]] = {}
            for text in batch["text"]:
                for f, d in densities(text.as_py(), None, known).items():
                    own = met.get(f)
                    if own is None:
                        if len(f) > LONGEST_FEATURE or (wanted is not None and not wanted[_slot(f)]):
                            continue
                        own = met[f] = [0, 0.0]
                    own[0] += 1
                    own[1] += d
            yield pa.RecordBatch.from_arrays([pa.array(list(met), pa.string()), pa.array([v[0] for v in met.values()], pa.int64()), pa.array([v[1] for v in met.values()], pa.float64())], names=["feature", "met", "density"])

    return texts.select("text").mapInArrow(add, "feature string, met long, density double").groupBy("feature").agg(F.sum("met").alias("met"), F.sum("density").alias("density"))


def _vectors(texts: DataFrame, chosen: list[str], rows: int) -> np.ndarray:
    """Densities of the chosen features of at most so many texts: what the driver gets is bounded in bytes."""
    place = {f: k for k, f in enumerate(chosen)}

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[str, tuple[str, ...]] = {}
        for batch in batches:
            x = np.zeros((batch.num_rows, len(place)), dtype=np.float32)
            for n, text in enumerate(batch["text"]):
                for f, d in densities(text.as_py(), place, known).items():
                    x[n, place[f]] = d
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array([r.tobytes() for r in x], pa.binary())], names=["doc_id", "x"])

    got = texts.select("doc_id", "text").mapInArrow(add, "doc_id long, x binary").orderBy(F.xxhash64("doc_id"), "doc_id", "x").limit(rows).toPandas()["x"]
    return np.array([np.frombuffer(x, dtype=np.float32) for x in got], dtype=np.float32).reshape(-1, len(place))


def fit(docs: DataFrame, labels: DataFrame, usable: Column, toxic_rows: int = TOXIC_ROWS, unlabelled_rows: int = UNLABELLED_ROWS) -> ToxicModel:
    """Features are counted and chosen on the executors; the driver gets a bounded matrix of their densities."""
    scratch = Scratch(docs.sparkSession, "toxicity")
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter("doc_id IS NOT NULL")
    known = labels.filter(usable).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("y")).filter("doc_id IS NOT NULL AND y IN (0, 1)")
    prior = float(known.agg(F.avg("y")).first()[0] or 0.0)
    order = (F.xxhash64("doc_id"), "doc_id")
    confirmed = known.filter("y = 1").select("doc_id").distinct().orderBy(*order).limit(toxic_rows)
    some = own.select("doc_id").distinct().orderBy(*order).limit(unlabelled_rows)  # at most so many ids
    toxic, others = (scratch.put(own.join(F.broadcast(ids), "doc_id").select("doc_id", "text"), name) for ids, name in ((confirmed, "toxic"), (some, "unlabelled")))
    n, m = toxic.count(), others.count()
    share = min(max(prior, 1e-9), 1 - 1e-9)
    plain = ToxicModel(math.log(share / (1 - share)), {})
    if not n or not m or not 0 < prior < 1:
        return plain
    usable_features = scratch.put(_feature_sums(toxic).filter(F.col("met") >= max(2, n // 200)), "features")
    marks = np.zeros(SLOTS, dtype=bool)
    slots = usable_features.select((F.crc32(F.col("feature").cast("binary")) % SLOTS).cast("long").alias("s")).distinct().toPandas()["s"]
    marks[slots.to_numpy(dtype=np.int64)] = True
    among_others = _feature_sums(others, marks).select("feature", F.col("density").alias("other"))
    # how much denser a feature is among the toxic; the rest cannot tell them apart
    a, d = F.col("density") / n, F.coalesce("other", F.lit(0.0)) / m
    lift = usable_features.join(among_others, "feature", "left").select("feature", F.round(a * F.log(a / (d + 1e-6)), 9).alias("lift"))
    chosen = [r["feature"] for r in lift.filter("lift > 0").orderBy(F.desc("lift"), "feature").limit(MOST_FEATURES).collect()]
    if not chosen:
        return plain
    x, y = _vectors(toxic, chosen, toxic_rows), _vectors(others, chosen, unlabelled_rows)
    scratch.drop_all()
    b, w = nn_pu_fit(np.concatenate([x, y]), np.arange(len(x) + len(y)) < len(x), prior)
    return ToxicModel(float(b), {f: float(v) for f, v in zip(chosen, w, strict=True) if abs(v) > 1e-4})


def score(docs: DataFrame, model: ToxicModel, keep: list[str]) -> DataFrame:
    """``keep`` columns and the score of the whole text."""
    schema = docs.select(*keep).schema.add("score", "double")

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = model.scorer()
        for batch in batches:
            got = [own(x.as_py()) for x in batch["__text"]]
            yield pa.RecordBatch.from_arrays([*[batch[c] for c in keep], pa.array(got, pa.float64())], names=schema.names)

    return docs.select(*keep, F.col("text").alias("__text")).mapInArrow(add, schema)
