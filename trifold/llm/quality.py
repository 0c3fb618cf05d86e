"""A sparse ensemble of rules over text statistics, compiled into column expressions.

1. Statistics of whole texts (lengths, shares of character classes, repetition of words
   and lines, compressibility), one Arrow pass, a fixed number of columns.
2. On the driver, from a bounded sample of labelled rows: boosted shallow regression trees
   in numpy; every path from a root to a node is a conjunctive rule.
3. A lasso logistic fit over the rules (proximal gradient) keeps a few with weights.
4. The kept rules become one Spark expression over the statistics; scoring all documents
   is a projection without joins.

Defined results: null and empty texts have the statistics of an empty text and are scored
like others; documents with several label rows count as so many examples, null labels are
ignored; without usable labels of both kinds the score is the share of ones (0.5 without
any); repeated rows get equal scores; an empty table gives no rows.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Most labelled rows that a fit reads; which ones follows from a hash of doc_id.
FIT_ROWS = 10_000
UPPER = bytes(range(65, 91))
LOWER = bytes(range(97, 123))
DIGITS = bytes(range(48, 58))
BLANKS = b" \t\n\r\x0b\x0c"
STOPS = b".,;:?'\"()-!"
HIGH = bytes(range(128, 256))
NAMES = (
    "log_bytes", "log_words", "word_bytes", "unique_words", "top_word", "upper", "digits", "symbols", "stops", "exclamations",
    "high", "blanks", "log_lines", "repeated_lines", "words_per_stop", "words_with_symbols", "short_words", "long_words", "compressed", "bars",
    "capital_words", "unique_bigrams", "ends_with_stop",
)
SYMBOL_BYTES = bytes(b for b in range(33, 127) if b not in UPPER + LOWER + DIGITS + STOPS)


def statistics(text: str | None) -> tuple[float, ...]:
    raw = (text or "").encode("utf-8", "surrogatepass")
    n = len(raw)
    words = raw.split()
    w = len(words)
    one, many = max(n, 1), max(w, 1)
    left = lambda drop: (n - len(raw.translate(None, drop))) / one
    counts: dict[bytes, int] = {}
    for x in words:
        counts[x] = counts.get(x, 0) + 1
    lines = [x for x in raw.split(b"\n") if x]
    stops = raw.count(b".") + raw.count(b"?") + raw.count(b"!")
    joined = b" ".join(words)
    odd = joined.translate(_ODD)  # symbols become one byte, so that counting words with any is one pass
    sizes = list(map(len, words))
    return (
        math.log1p(n), math.log1p(w), (n - w) / many if w else 0.0, len(counts) / many, max(counts.values(), default=0) / many, left(UPPER), left(DIGITS), left(SYMBOL_BYTES), left(STOPS), raw.count(b"!") / one,
        left(HIGH), left(BLANKS), math.log1p(len(lines)), 1 - len(set(lines)) / max(len(lines), 1), w / (stops + 1), sum(b"#" in x for x in odd.split(b" ")) / many if b"#" in odd else 0.0, sum(s <= 3 for s in sizes) / many, sum(s > 12 for s in sizes) / many, len(zlib.compress(raw, 1)) / one, raw.count(b"|") / one,
        sum(x[:1].isupper() for x in words) / many, len(set(zip(words, words[1:], strict=False))) / max(w - 1, 1), float(raw[-1:] in (b".", b"?", b"!")),
    )


_ODD = bytes(35 if b in SYMBOL_BYTES else b for b in range(256))


def with_statistics(docs: DataFrame, keep: list[str]) -> DataFrame:
    """``keep`` columns and one double a statistic, named ``__stat_<name>``."""
    schema = docs.select(*keep).schema
    for name in NAMES:
        schema = schema.add(f"__stat_{name}", "double")

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = np.array([statistics(x.as_py()) for x in batch["__text"]], dtype=np.float64).reshape(-1, len(NAMES))
            yield pa.RecordBatch.from_arrays([*[batch[c] for c in keep], *[pa.array(np.ascontiguousarray(c)) for c in rows.T]], names=schema.names)

    return docs.select(*keep, F.col("text").alias("__text")).mapInArrow(add, schema)


@dataclass(frozen=True)
class Rule:
    """A conjunction of (statistic, is greater, threshold) and its weight."""

    terms: tuple[tuple[int, bool, float], ...]
    weight: float = 0.0

    def holds(self, x: np.ndarray) -> np.ndarray:
        out = np.ones(len(x), dtype=bool)
        for k, greater, t in self.terms:
            out &= (x[:, k] > t) if greater else (x[:, k] <= t)
        return out

    def column(self) -> Column:
        out = None
        for k, greater, t in self.terms:
            c = F.col(f"__stat_{NAMES[k]}")
            term = c > F.lit(t) if greater else c <= F.lit(t)
            out = term if out is None else out & term
        return out


@dataclass(frozen=True)
class RuleModel:
    intercept: float
    rules: tuple[Rule, ...]

    def logit(self) -> Column:
        """Weights are summed in a fixed order, in the JVM."""
        out = F.lit(self.intercept)
        for r in self.rules:
            out = out + F.when(r.column(), F.lit(r.weight)).otherwise(F.lit(0.0))
        return out

    def score(self) -> Column:
        return 1.0 / (1.0 + F.exp(-self.logit()))

    def predict(self, x: np.ndarray) -> np.ndarray:
        z = np.full(len(x), self.intercept)
        for r in self.rules:
            z += r.weight * r.holds(x)
        return 1 / (1 + np.exp(-z))


def _split(codes: np.ndarray, target: np.ndarray, bins: int) -> tuple[float, int, int]:
    """(gain, statistic, last bin on the left) of the best split by squared error."""
    best = (0.0, -1, -1)
    total, n = target.sum(), len(target)
    for k in range(codes.shape[1]):
        count = np.bincount(codes[:, k], minlength=bins)[:-1].cumsum()
        sums = np.bincount(codes[:, k], weights=target, minlength=bins)[:-1].cumsum()
        ok = (count >= 8) & (n - count >= 8)
        if not ok.any():
            continue
        gain = np.where(ok, sums**2 / np.maximum(count, 1) + (total - sums) ** 2 / np.maximum(n - count, 1), -np.inf) - total**2 / n
        at = int(gain.argmax())
        if gain[at] > best[0] + 1e-9:
            best = (float(gain[at]), k, at)
    return best


def grow_rules(x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 3, bins: int = 48, rate: float = 0.2, seed: int = 7) -> list[Rule]:
    """Distinct rules of the nodes of boosted trees, each tree on half of the rows."""
    rng = np.random.default_rng(seed)
    edges = [np.unique(np.quantile(c, np.linspace(0, 1, bins)[1:-1])) for c in x.T]
    codes = np.stack([np.searchsorted(e, c, "left") for e, c in zip(edges, x.T, strict=True)], axis=1)
    z = np.full(len(y), math.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
    found: dict[tuple, None] = {}
    for _ in range(trees):
        p = 1 / (1 + np.exp(-z))
        rows = rng.choice(len(y), min(len(y), max(16, len(y) // 2)), replace=False)
        stack = [((), rows, np.arange(len(y)), 0)]
        while stack:
            terms, own, everyone, level = stack.pop()
            gain, k, at = _split(codes[own], (y - p)[own], bins + 1) if level < depth and len(own) >= 32 else (0.0, -1, -1)
            if k < 0:
                r = (y - p)[own].sum() / max((p * (1 - p))[own].sum(), 1.0)
                z[everyone] += rate * np.clip(r, -4, 4)
                continue
            t = float(edges[k][at])
            for greater in (False, True):
                side = terms + ((k, greater, t),)
                found.setdefault(side)
                pick = lambda r: r[(codes[r, k] > at) == greater]  # noqa: B023, E731
                stack.append((side, pick(own), pick(everyone), level + 1))
    return [Rule(t) for t in found]


def lasso_logistic(r: np.ndarray, y: np.ndarray, penalty: float, steps: int = 400) -> tuple[float, np.ndarray]:
    """Accelerated proximal gradient on standardised columns; the intercept is free."""
    mean, spread = r.mean(axis=0), r.std(axis=0) + 1e-9
    s = ((r - mean) / spread).astype(np.float32)
    n, m = s.shape
    v = np.ones(m, dtype=np.float32)
    for _ in range(15):
        v = s.T @ (s @ v)
        v /= np.linalg.norm(v) + 1e-12
    rate = 1.0 / (0.25 * float(np.linalg.norm(s @ v) ** 2) / n + 0.25)
    w, b = np.zeros(m, dtype=np.float32), math.log((y.mean() + 1e-9) / (1 - y.mean() + 1e-9))
    ww, bb, t = w.copy(), b, 1.0
    for _ in range(steps):
        g = 1 / (1 + np.exp(-(s @ ww + bb))) - y
        new = ww - rate * (s.T @ g.astype(np.float32)) / n
        new = np.sign(new) * np.maximum(np.abs(new) - rate * penalty, 0)
        nb = bb - rate * float(g.mean())
        t2 = (1 + math.sqrt(1 + 4 * t * t)) / 2
        ww, bb = new + (t - 1) / t2 * (new - w), nb + (t - 1) / t2 * (nb - b)
        w, b, t = new, nb, t2
    weights = w / spread
    return b - float(mean @ weights), weights


def fit_rules(x: np.ndarray, y: np.ndarray, penalty: float = 0.002) -> RuleModel:
    if not len(y) or y.min() == y.max():
        share = float(np.clip(y.mean() if len(y) else 0.5, 1e-6, 1 - 1e-6))
        return RuleModel(math.log(share / (1 - share)), ())
    rules = grow_rules(x, y)
    r = np.stack([q.holds(x) for q in rules], axis=1).astype(np.float64) if rules else np.zeros((len(y), 1))
    b, w = lasso_logistic(r, y, penalty)
    return RuleModel(float(b), tuple(Rule(q.terms, float(a)) for q, a in zip(rules, w, strict=False) if abs(a) > 1e-6))


def remainder(mod: int) -> Column:
    return F.crc32(F.col("doc_id").cast("string")) % mod


def fit(docs: DataFrame, labels: DataFrame, usable: Column, fit_rows: int = FIT_ROWS) -> RuleModel:
    """``usable``: which label rows may be learned from (an expression over doc_id)."""
    known = labels.filter(usable).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("y")).filter("doc_id IS NOT NULL AND y IN (0, 1)")
    few = known.orderBy(F.xxhash64("doc_id"), "doc_id", "y").limit(fit_rows)  # at most fit_rows small rows
    rows = with_statistics(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(few), "doc_id"), ["doc_id", "y"])
    # a doc_id may have any number of rows: their statistics are bounded too
    rows = rows.orderBy(F.xxhash64("doc_id"), *rows.columns).limit(fit_rows).toPandas()
    rows = rows.sort_values(list(rows.columns), ignore_index=True)
    return fit_rules(rows[[f"__stat_{n}" for n in NAMES]].to_numpy(dtype=np.float64), rows["y"].to_numpy(dtype=np.float64))


def score(docs: DataFrame, model: RuleModel, keep: list[str], out: str = "score") -> DataFrame:
    return with_statistics(docs, keep).select(*keep, model.score().alias(out))
