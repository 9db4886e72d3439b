"""The forms that need Python: average precision as a grouped aggregate, and
table functions. The engine itself uses the DataFrame forms; these serve users of
SQL who want one call."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tandem.operators.emd import line_emd


def precision_sum(rank: pd.Series, relevant: pd.Series) -> float:
    """Precision at every relevant rank, added up; null relevance is none."""
    rows = pd.DataFrame({"rank": rank, "rel": relevant.fillna(0).astype(float)}).sort_values("rank", kind="stable")
    return float((rows["rel"] * rows["rel"].cumsum() / rows["rank"]).sum())


def average_precision_udaf():
    """Takes the group's answers as a whole, so for runs of top-n length; E3
    is the form without Python."""

    @F.pandas_udf("double")
    def average_precision(rank: pd.Series, relevant: pd.Series) -> float:
        return precision_sum(rank, relevant)

    return average_precision


class QGrams:
    """(gram_no, frames) of an array of frame numbers; one that is shorter than
    q gives a single gram padded with its last frame; an empty or null one none."""

    def eval(self, frames, q: int = 2):
        frames = list(frames or [])
        if q < 1:
            raise ValueError("q is 1 or more")
        if frames and len(frames) < q:
            frames += frames[-1:] * (q - len(frames))
        for n in range(len(frames) - q + 1 if frames else 0):
            yield n, frames[n : n + q]


class SignaturePairs:
    """(left_sig, right_sig, emd, simc) of all signatures of two series, each
    an array of (sig_no, cuboids of (v, mu)) rows; nothing if one is null or empty."""

    def eval(self, left, right):
        a, b = ([(s[0], [(c[0], c[1]) for c in s[1]]) for s in side or []] for side in (left, right))
        for i, x in a:
            for j, y in b:
                d = line_emd(x, y)
                yield i, j, d, 1 / (1 + d)


TABLE_FUNCTIONS = {
    "qgrams": (QGrams, "gram_no int, frames array<int>"),
    "signature_pairs": (SignaturePairs, "left_sig int, right_sig int, emd double, simc double"),
}


def register_python(spark: SparkSession) -> None:
    """Registers the aggregate and both table functions for SQL."""
    spark.udf.register("average_precision", average_precision_udaf())
    for name, (handler, schema) in TABLE_FUNCTIONS.items():
        spark.udtf.register(name, F.udtf(handler, returnType=schema))
