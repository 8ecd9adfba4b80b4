"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams.

Document frequencies of the hashed n-grams are counted over all labelled training documents. Weights are
fitted by follow-the-regularised-leader (per-coordinate rates, elastic-net penalties, so most weights are
exactly zero) on a bounded sample of them, ``SAMPLE`` rows with an equal share for every language; a part that the
fit doesn't see calibrates a temperature. Every document is scored over its whole text.

Defined cases: text that is null or has no letter gets ``und`` and score 0; ties go to the language first in
code-point order; with no labelled training document every text gets ``und``; rows that repeat are separate
rows; an empty table gives no rows; other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .features import PACKED, char_ngrams, packed, stratified_sample, unpacked

DIMS, SAMPLE, EPOCHS = 1 << 13, 4000, 3


def lettered(text: str | None) -> bool:
    """Has the text a letter? Fractions, superscripts and numerals in circles are none."""
    return any(map(str.isalpha, text or ""))


@dataclass
class Model:
    langs: list[str]
    idf: np.ndarray
    weights: np.ndarray  # dims + 1 (bias) x languages
    temperature: float = 1.0

    def features(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        i, n = char_ngrams(text, len(self.idf))
        v = np.log1p(n) * self.idf[i]
        return i, v / (np.sqrt((v * v).sum()) or 1.0)

    def chances(self, i: np.ndarray, v: np.ndarray) -> np.ndarray:
        z = (v @ self.weights[i] + self.weights[-1]) / self.temperature
        e = np.exp(z - z.max())
        return e / e.sum()

    def predict(self, text: str | None) -> tuple[str, float]:
        if not self.langs or not lettered(text):
            return "und", 0.0
        p = self.chances(*self.features(text))
        k = int(p.argmax())
        return self.langs[k], float(p[k])


def ftrl(rows: list, dims: int, classes: int, epochs: int = EPOCHS, alpha: float = 0.5, beta: float = 1.0, l1: float = 0.02, l2: float = 0.1) -> np.ndarray:
    """Weights (dims + 1, classes) from rows of (indices, values, class), read in order, epochs times.

    A row of a rare class weighs more, by the root of how rare it is, up to 20.
    """
    had = np.bincount([y for _, _, y in rows], minlength=classes)
    worth = np.clip(np.sqrt(len(rows) / max(1, (had > 0).sum()) / np.maximum(1, had)), 1.0, 20.0)
    z, n = np.zeros((dims + 1, classes)), np.zeros((dims + 1, classes))
    solve = lambda z, n: np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((beta + np.sqrt(n)) / alpha + l2))
    for _ in range(epochs):
        for i, v, y in rows:
            i, v = np.append(i, dims), np.append(v, 1.0)
            zi, ni = z[i], n[i]
            w = solve(zi, ni)
            s = v @ w
            e = np.exp(s - s.max())
            g = e / e.sum()
            g[y] -= 1.0
            g = worth[y] * v[:, None] * g
            z[i] = zi + g - (np.sqrt(ni + g * g) - np.sqrt(ni)) / alpha * w
            n[i] = ni + g * g
    return solve(z, n)


def temperature(model: Model, rows: list) -> float:
    """The one of a fixed grid that makes the labels of unseen rows likeliest."""
    if not rows:
        return 1.0
    logits = np.array([v @ model.weights[i] + model.weights[-1] for i, v, _ in rows])
    y = np.array([k for _, _, k in rows])

    def loss(t: float) -> float:
        s = logits / t
        s = s - s.max(1, keepdims=True)
        return float((np.log(np.exp(s).sum(1)) - s[np.arange(len(y)), y]).mean())

    return min(np.geomspace(0.05, 5.0, 60), key=loss)


def seen_ngrams(dims: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df = np.zeros(dims, np.int64)
        n = 0
        for b in batches:
            for text in b.column(0):
                df[char_ngrams(text.as_py() or "", dims)[0]] += 1
                n += 1
        i = np.nonzero(df)[0]
        yield pa.RecordBatch.from_arrays([pa.array([-1, *i.tolist()], pa.int32()), pa.array([n, *df[i].tolist()], pa.int64())], ["feature", "n"])

    return run


def fit(rows: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample: int = SAMPLE, dims: int = DIMS, seed: int = 5) -> Model:
    """A model from labelled rows (null languages are left out)."""
    rows = rows.where(F.col(lang_col).isNotNull()).select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang"))
    df = dict(rows.select("text").mapInArrow(seen_ngrams(dims), "feature int, n long").groupBy("feature").agg(F.sum("n")).collect())  # at most dims + 1 numbers
    total = df.pop(-1, 0)
    idf = np.zeros(dims)
    for i, n in df.items():
        idf[i] = np.log((1 + total) / (1 + n)) + 1.0
    langs = [r[0] for r in rows.select("lang").distinct().orderBy("lang").limit(1001).collect()]
    model = Model(langs, idf, np.zeros((dims + 1, max(1, len(langs)))))

    def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for i, text, lang in zip(*(b.column(k).to_pylist() for k in range(3)), strict=True):
                if lettered(text):
                    k, v = model.features(text)
                    out.append({"doc_id": i, "lang": lang, **packed(k, v)})
            yield pa.RecordBatch.from_pylist(out, pa.schema([("doc_id", pa.int64()), ("lang", pa.string()), *PACKED]))

    # At most sample x dims numbers reach the driver, as bytes; whole texts stay where they are.
    picked = stratified_sample(rows, "doc_id", "lang", sample, seed).mapInArrow(featured, "doc_id long, lang string, at binary, value binary").collect()
    picked.sort(key=lambda r: (r.doc_id is None, r.doc_id or 0, r.lang, r.at, r.value))
    order = np.random.default_rng(seed).permutation(len(picked))
    data = [(*unpacked(picked[k]), langs.index(picked[k].lang)) for k in order]
    if not data:
        return Model([], idf, model.weights)
    cut = len(data) // 5
    model.weights = ftrl(data[cut:], dims, len(langs))
    model.temperature = temperature(model, data[:cut])
    return model


def held_out(id_col: str = "doc_id") -> Column:
    """Rows that no fit may see: crc32 of the id as text, mod 4, is 2."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def scored(model: Model, carry: int):
    """Adds lang_pred and score to batches whose last column is the text; the first ``carry`` go through."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [model.predict(t.as_py()) for t in b.column(carry)]
            cols = [b.column(k) for k in range(carry)] + [pa.array([x for x, _ in out], pa.string()), pa.array([s for _, s in out], pa.float64())]
            yield pa.RecordBatch.from_arrays(cols, [b.schema.field(k).name for k in range(carry)] + ["lang_pred", "score"])

    return run


def identify(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, lang_pred, score for each document."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), held_out(id_col).alias("held_out"), F.col(text_col).alias("text"))
    return rows.mapInArrow(scored(model, 2), "doc_id long, held_out boolean, lang_pred string, score double")


def keep_recognised(docs: DataFrame, least: float = 0.4, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """Documents whose language the model recognises with a score of ``least`` at least; columns as they came."""
    model = fit(docs.where(~held_out(id_col)), id_col, text_col, lang_col)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array([model.predict(t.as_py())[1] >= least for t in b.column(at)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
