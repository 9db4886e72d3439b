"""Operator 8: language identification by error-correcting output codes.

Every language has a codeword; each bit is predicted by a binary classifier over
hashed byte n-grams (logistic loss, square roots of relative frequencies). A
text gets the codeword of least weighted loss, where a bit weighs by how well it
is predicted in training; if the runner-up is about as near, the prediction is
flagged ambiguous. Up to six languages have all distinct two-sided splits as
their bits, more have a seeded random code.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tandem.llm.common import held_out, released, table, text_slices

DIMS = 1 << 12
#: Rows a language is learned from, at most; the only bounded step.
PER_LANGUAGE = 400
#: Rows in all, at most, but for one of every language: languages share them
#: evenly. It bounds the driver's matrix (16 KB a row). Every language is learned.
SAMPLE = 12_800
#: With more languages codewords are only drawn distinct, not compared pair by pair.
LANGUAGES = 64
STEPS = 300
#: Losses per bit closer than this are a draw.
AMBIGUOUS = 0.05

_LUT = np.full(256, 32, np.uint8)
_LUT[ord("a") : ord("z") + 1] = np.arange(ord("a"), ord("z") + 1)
_LUT[ord("A") : ord("Z") + 1] = np.arange(ord("a"), ord("z") + 1)
_LUT[128:] = np.arange(128, 256)


def features(buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """(rows, DIMS) square roots of the shares of hashed bigrams and trigrams of
    letters; n-grams that cross a row's end or hold no letter don't count."""
    rows = len(offsets) - 1
    out = np.zeros(rows * DIMS, np.float32)
    b = _LUT[buf].astype(np.uint32)
    if len(b) >= 2:
        row = np.repeat(np.arange(rows, dtype=np.int64), np.diff(offsets))
        for n, odd in ((2, 0x85EBCA6B), (3, 0x9E3779B1)):
            m = len(b) - n + 1
            if m <= 0:
                continue
            code = b[:m].copy()
            for k in range(1, n):
                code = code * np.uint32(256) + b[k : k + m]
            blank = sum(32 << 8 * k for k in range(n))
            good = (row[:m] == row[n - 1 :]) & (code != blank)
            at = row[:m][good] * DIMS + ((code[good] * np.uint32(odd)) >> np.uint32(20)).astype(np.int64)
            out += np.bincount(at, minlength=rows * DIMS).astype(np.float32)
    out = out.reshape(rows, DIMS)
    total = out.sum(1, keepdims=True)
    return np.sqrt(out / np.maximum(total, 1))


def codewords(k: int) -> np.ndarray:
    """(k, bits) of -1 and 1, rows distinct, both signs in every column."""
    if k <= 1:
        return np.ones((k, 0), np.int8)
    if k <= 6:
        bits = [[1 if (j >> (k - 1 - c)) & 1 else -1 for c in range(k)] for j in range(2 ** (k - 1), 2**k - 1)]
        return np.array(bits, np.int8).T
    rng = np.random.default_rng(k)
    if k > LANGUAGES:  # too many pairs to compare; distinct rows do
        while True:
            code = rng.choice(np.array([-1, 1], np.int8), (k, int(np.ceil(10 * np.log2(k)))))
            code = code[:, abs(code.sum(0, dtype=np.int64)) < k]
            if len(np.unique(code, axis=0)) == k:
                return code
    best, distance = None, -1
    for _ in range(64):
        code = rng.choice(np.array([-1, 1], np.int8), (k, int(np.ceil(10 * np.log2(k)))))
        code = code[:, abs(code.sum(0)) < k]
        nearest = min(int((code[i] != code[j]).sum()) for i in range(k) for j in range(i))
        if nearest > distance:
            best, distance = code, nearest
    return best


@dataclass
class Model:
    languages: list[str]
    code: np.ndarray
    weights: np.ndarray
    bias: np.ndarray
    trust: np.ndarray

    def decode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Best language, its score, and the margin to the runner-up."""
        n, k = len(x), len(self.languages)
        if k == 1:
            return np.zeros(n, int), np.ones(n), np.ones(n)
        s = x @ self.weights + self.bias
        if k > LANGUAGES:  # the same sums without a value per row, language and bit
            loss = (np.logaddexp(0, -s) * self.trust) @ (self.code > 0).T + (np.logaddexp(0, s) * self.trust) @ (self.code < 0).T
        else:
            loss = np.logaddexp(0, -s[:, None, :] * self.code[None, :, :]) @ self.trust
        best = loss.argmin(1)
        p = np.exp(-(loss - loss.min(1, keepdims=True)) * self.code.shape[1])
        two = np.partition(loss, 1, axis=1)
        return best, p.max(1) / p.sum(1), two[:, 1] - two[:, 0]


def fit(x: np.ndarray, y: np.ndarray, languages: list[str]) -> Model:
    code = codewords(len(languages))
    bits = code[y].astype(np.float32)
    weights, bias = np.zeros((x.shape[1], code.shape[1]), np.float32), np.zeros(code.shape[1], np.float32)
    share = np.bincount(y, minlength=len(languages))
    weight = (1 / share[y] / len(languages)).astype(np.float32)[:, None]  # languages count alike
    mw, mb, rate = np.zeros_like(weights), np.zeros_like(bias), 40.0
    for _ in range(STEPS if code.shape[1] else 0):  # gradient steps with momentum
        s = x @ weights + bias
        g = -bits / (1 + np.exp(np.clip(bits * s, -30, 30))) * weight
        mw = 0.9 * mw + x.T @ g + 1e-5 * weights
        mb = 0.9 * mb + g.sum(0)
        weights = weights - rate * 0.1 * mw
        bias = bias - rate * 0.1 * mb
    right = (((x @ weights + bias) * bits > 0) * weight).sum(0) if code.shape[1] else np.zeros(0)
    trust = np.maximum(right - 0.5, 0.01)
    return Model(languages, code, weights, bias, trust / trust.sum() if len(trust) else trust)


def _rows(batches: Iterator[pa.RecordBatch], place: int) -> Iterator[tuple[pa.RecordBatch, np.ndarray]]:
    for batch in batches:
        for i, j, buf, offsets in text_slices(batch.column(place), 1 << 19):
            for a in range(i, j, 256):  # short texts: bounds the feature matrix
                z = min(j, a + 256)
                o = offsets[a - i : z - i + 1]
                yield batch.slice(a, z - a), features(buf[o[0] : o[-1]], o - o[0])


def _sampled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part, x in _rows(batches, 1):
        yield pa.RecordBatch.from_arrays([part.column(0), pa.array([r.tobytes() for r in x.astype(np.float16)], pa.binary())], names=["lang", "x"])


def learn(docs: DataFrame, per_language: int = PER_LANGUAGE) -> Model:
    """A model of every language from at most `per_language` rows of each and SAMPLE
    rows in all, but one of each language at least, chosen by the MD5 of their id.
    Rows held out, or with a null text, language or id, or without letters, teach
    nothing; an empty table gives a model without languages."""
    rows = docs.filter(~held_out(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull())
    many = rows.select("lang").distinct().count()
    per_language = max(1, min(per_language, SAMPLE // max(1, many)))
    order = W.partitionBy("lang").orderBy(F.md5(F.col("doc_id").cast("string").cast("binary")), "doc_id")
    # at most SAMPLE ids, or one a language
    ids = rows.select("lang", "doc_id").withColumn("r", F.row_number().over(order)).filter(F.col("r") <= per_language).select("doc_id", "lang")
    sample = rows.select("lang", "text", "doc_id").join(F.broadcast(ids), ["doc_id", "lang"], "left_semi").select("lang", "text")
    found = sample.mapInArrow(_sampled, "lang string, x binary").toPandas()
    found = found.assign(digest=[hashlib.md5(v).hexdigest() for v in found["x"]]).sort_values(["lang", "digest"]) if len(found) else found
    x = np.frombuffer(b"".join(found["x"]), np.float16).reshape(-1, DIMS).astype(np.float32)
    keep = x.any(1)
    x, lang = x[keep], found["lang"].to_numpy()[keep] if len(found) else np.empty(0, object)
    languages = sorted(set(lang))
    number = {v: k for k, v in enumerate(languages)}
    return fit(x, np.array([number[v] for v in lang], int), languages)


def _letters(text: str | None) -> bool:
    return bool(text) and (any("a" <= c <= "z" or "A" <= c <= "Z" for c in text[:64]) or any(map(str.isalpha, text)))


def with_letters(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The rows whose text has a letter."""
    place = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array([_letters(t.as_py()) for t in batch.column(place)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


_PREDICTED = (("lang_pred", T.StringType()), ("score", T.DoubleType()), ("margin", T.DoubleType()), ("ambiguous", T.BooleanType()))


def _predictor(model: Model, place: int, names: list[str]):
    """Adds the prediction columns, so named, behind those of each batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, x in _rows(batches, place):
            known = np.array([_letters(t.as_py()) for t in part.column(place)], bool) & bool(model.languages)
            label, score, margin = np.full(len(x), "und", object), np.zeros(len(x)), np.zeros(len(x))
            if model.languages:
                best, p, gap = model.decode(x)
                label[known] = np.array(model.languages, object)[best[known]]
                score[known], margin[known] = p[known], gap[known]
            found = [pa.array(label, pa.string()), pa.array(score), pa.array(margin), pa.array((margin < AMBIGUOUS) & known)]
            yield pa.RecordBatch.from_arrays([*part.columns, *found], names=[*part.schema.names, *names])

    return run


def predict_rows(docs: DataFrame, model: Model, keep: list[str], text_col: str = "text", prefix: str = "") -> DataFrame:
    """Columns `keep` of docs, the text among them, with the prediction behind:
    lang_pred, score, margin and ambiguous, each named with the prefix. A prefix
    that leaves a name which `keep` has is an error."""
    names = [prefix + name for name, _ in _PREDICTED]
    clash = set(names) & set(keep)
    if clash:
        raise ValueError(f"columns of the same name: {sorted(clash)}")
    rows = docs.select(*keep)
    schema = T.StructType([*rows.schema.fields, *(T.StructField(n, kind) for n, (_, kind) in zip(names, _PREDICTED, strict=True))])
    return rows.mapInArrow(released(_predictor(model, keep.index(text_col), names)), schema)


def accepted(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """The rows of docs, whatever its columns are called, whose text has a language
    that is not in doubt."""
    prefix = "_"
    while any(c.startswith(prefix) for c in docs.columns):
        prefix += "_"
    found = predict_rows(docs, model, list(docs.columns), text_col, prefix)
    return found.filter((F.col(f"{prefix}lang_pred") != "und") & ~F.col(f"{prefix}ambiguous")).select(*docs.columns)


def predict(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, lang_pred, score, margin, ambiguous of every row. `und`
    with score 0 if the text is null or has no letter, or nothing was learned;
    repeated rows stay; other columns are ignored."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    rows = rows.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text")
    return predict_rows(rows, model, ["doc_id", "held_out", "text"]).drop("text")


def op8_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return predict(docs, learn(docs))
