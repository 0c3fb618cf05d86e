"""Functions that built-in expressions cannot give at any rank, in Arrow batches; and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@F.pandas_udf("double")
def cosine_arrow(a: pd.Series, b: pd.Series) -> pd.Series:
    """Cosine of long vectors; 0 if either is zero."""
    x, y = np.stack(a.to_numpy()).astype(float), np.stack(b.to_numpy()).astype(float)
    size = np.linalg.norm(x, axis=1) * np.linalg.norm(y, axis=1)
    return pd.Series(np.divide((x * y).sum(axis=1), size, out=np.zeros(len(size)), where=size > 0))


def group_gram(f: DataFrame, group: str, rank: int) -> DataFrame:
    """(group, p, q, g): a Gram matrix a group, with sums inside tasks so that no group is gathered."""

    def local(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            rows = []
            for key, own in frame.groupby(group):
                m = np.stack(own["f"].to_numpy())
                g = m.T @ m
                rows += [(key, p, q, g[p, q]) for p in range(rank) for q in range(p, rank)]
            yield pd.DataFrame(rows, columns=[group, "p", "q", "g"])

    kind = f.schema[group].dataType.simpleString()
    return f.select(group, "f").mapInPandas(local, f"{group} {kind}, p int, q int, g double").groupBy(group, "p", "q").agg(F.sum("g").alias("g"))


def pinv_by_group(cells: DataFrame, group: str, rank: int) -> DataFrame:
    """(group, p, q, g) upper triangles to their pseudo-inverses; a group is R x R numbers."""
    from ..operators.small import pinv_psd

    kind = cells.schema[group].dataType.simpleString()

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        g = np.zeros((rank, rank))
        for p, q, v in zip(frame["p"], frame["q"], frame["g"], strict=True):
            g[p, q] = g[q, p] = v
        inverse = pinv_psd(g)
        return pd.DataFrame([(frame[group].iloc[0], p, q, inverse[p, q]) for p in range(rank) for q in range(rank)], columns=[group, "p", "q", "g"])

    return cells.groupBy(group).applyInPandas(one, f"{group} {kind}, p int, q int, g double")


@F.udtf(returnType="a string, b string, c string")
class WordTriples:
    """Three words in a row, as a table function."""

    def eval(self, text: str):
        import re

        own = [w for w in re.split(r"[\W_]+", (text or "").lower()) if w]
        yield from zip(own, own[1:], own[2:], strict=False)


@F.udtf(returnType="r int, x double")
class UnfoldRow:
    """The entries of a factor row."""

    def eval(self, f: list):
        yield from enumerate(f or [])


@F.udtf(returnType="r int, x double")
class KhatriRaoRow:
    """Entrywise products of two factor rows."""

    def eval(self, c: list, b: list):
        yield from ((r, p * q) for r, (p, q) in enumerate(zip(c or [], b or [], strict=False)))


def register(spark) -> None:
    spark.udtf.register("word_triples", WordTriples)
    spark.udtf.register("unfold_row", UnfoldRow)
    spark.udtf.register("khatri_rao_row", KhatriRaoRow)
    spark.udf.register("cosine_arrow", cosine_arrow)
