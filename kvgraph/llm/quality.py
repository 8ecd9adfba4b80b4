"""Document quality from weak labels.

Overlapping labellers, each of a few heuristics, vote bad, good or abstain on every document.
Expectation-maximisation over the counts of vote patterns (at most 3^m rows, counted over all documents)
estimates each labeller's chances to vote either way on good and on bad text, and the share of good text. The
posterior of a document's pattern labels it; a linear scorer over hashed n-grams and the votes is fitted on a bounded
sample (``SAMPLE`` documents) of these soft labels and scores every whole text.

Defined cases: null texts and texts without a word get posterior and score 0 and aren't kept; rows that repeat are separate
rows; an empty table gives no rows; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .features import PACKED, bounded_sample, char_ngrams, packed, unpacked

DIMS, SAMPLE, EPOCHS, KEEP = 1 << 14, 4000, 3, 0.5
WORDS = re.compile(r"[^\W\d_]+")
JUNK = re.compile(r"[#$%&*@^~|\\<>{}=_+]{2,}")


def vote(x: float, bad_above: float, good_below: float) -> int:
    return -1 if x >= bad_above else 1 if x <= good_below else 0


#: measure -> (labeller, bad from, good up to), of a measure that is high for bad text. Measures that move together
#: are one labeller, for the estimate takes labellers as independent: one that is bad makes it vote bad, it votes
#: good where all of them are good, else it abstains.
THRESHOLDS = {
    "symbols": ("noise", 0.08, 0.02),
    "digits": ("noise", 0.6, 0.2),
    "junk runs": ("noise", 0.02, 0.0),
    "odd words": ("noise", 0.25, 0.05),
    "capitals": ("shouting", 0.4, 0.12),
    "exclamations": ("shouting", 0.02, 0.002),
    "repeated words": ("repetition", 0.75, 0.6),
    "words said twice": ("repetition", 0.3, 0.05),
    "repeated lines": ("repetition", 0.35, 0.05),
}
LABELLERS = list(dict.fromkeys(name for name, _, _ in THRESHOLDS.values()))
#: What a labeller is taken to be before it is seen: of so many good texts it calls one bad; and the texts that this
#: counts as, whatever the size of the corpus.
FALSE_ALARMS, PSEUDO = 0.001, 200.0
#: Marks of ordinary sentences, which are no symbols however short the text.
ORDINARY = ".,;:?!'\"-()"


def measures(text: str) -> list[float]:
    """What the labellers look at, each high for bad text, over the whole text."""
    n = len(text)
    words = text.split()
    letters = WORDS.findall(text)
    alpha = sum(map(len, letters))
    spaces = n - sum(map(len, words))
    digits = sum(text.count(d) for d in "0123456789")
    ordinary = sum(text.count(c) for c in ORDINARY)
    capitals = sum(1 for w in letters if len(w) > 1 and w.isupper())
    lines = [x for x in text.split("\n") if x.strip()]
    trigrams = Counter(zip(words, words[1:], words[2:], strict=False))
    again = sum(c - 1 for c in trigrams.values())  # beyond the first time
    twice = sum(a == b for a, b in pairwise(words))
    return [
        max(0, n - alpha - spaces - digits - ordinary) / n,
        digits / n,
        len(JUNK.findall(text)) / max(1, len(words)),
        sum(1 for w in words if len(w) > 30 or (len(w) > 1 and not w[0].isalnum() and w[-1].isalnum())) / max(1, len(words)),
        capitals / max(1, len(letters)),
        text.count("!") / n,
        again / max(1, len(words) - 2),
        twice / max(1, len(words) - 1),
        1 - len(set(lines)) / max(1, len(lines)),
    ]


def votes(text: str) -> list[int]:
    """A vote of each labeller: -1 bad, 1 good, 0 neither."""
    out = dict.fromkeys(LABELLERS, 1)
    for x, (name, bad, good) in zip(measures(text), THRESHOLDS.values(), strict=True):
        out[name] = min(out[name], vote(x, bad, good))
    return list(out.values())


def pattern(text: str | None) -> int:
    """The votes as one number in base 3; -1 for a text without a word."""
    if not text or not text.split():
        return -1
    out = 0
    for v in votes(text):
        out = out * 3 + v + 1
    return out


def unpack(p: int, m: int) -> list[int]:
    return [p // 3 ** (m - 1 - k) % 3 for k in range(m)]


def expectation_maximisation(patterns: np.ndarray, counts: np.ndarray, rounds: int = 2000, kinds: int = 1) -> tuple[np.ndarray, np.ndarray, float, float]:
    """Posterior chance of good for each pattern, chances[class, labeller, vote] (bad, good), share of good, and the
    logarithm of the likelihood.

    kinds 1: bad text is one class, and the votes of a class are independent. As many kinds as labellers: bad text is
    of so many classes, each starting with what its labeller calls bad, for kinds of bad text that exclude each other
    aren't independent votes of one class. Priors weigh as much as PSEUDO texts a class, however large the corpus.
    """
    one, m = np.eye(3)[patterns], patterns.shape[1]  # one: pattern x labeller x vote
    if kinds == 1:
        good = 1 / (1 + np.exp(-(patterns - 1).sum(1).astype(float)))
        belongs = np.stack([1 - good, good])
    else:
        called = (patterns == 0).T.astype(float)
        good = np.where(called.any(0), 0.1, 0.9)
        belongs = np.concatenate([(1 - good) * np.where(called.any(0), called / np.maximum(1, called.sum(0)), 1 / m), good[None]])
    prior = np.full((len(belongs), m, 3), 0.5)
    if kinds > 1:
        prior[-1] += PSEUDO * np.array([FALSE_ALARMS, (1 - FALSE_ALARMS) / 2, (1 - FALSE_ALARMS) / 2])
        prior[range(m), range(m)] += PSEUDO * np.array([1 - FALSE_ALARMS, FALSE_ALARMS / 2, FALSE_ALARMS / 2])
    for _ in range(rounds):
        weight = belongs * counts
        chances = np.tensordot(weight, one, 1) + prior  # class x labeller x vote
        chances /= chances.sum(2, keepdims=True)
        share = (weight.sum(1) + 1) / (counts.sum() + len(weight))
        logs = np.log(share)[:, None] + np.einsum("plv,clv->cp", one, np.log(chances))
        top = logs.max(0)
        then, belongs = belongs, np.exp(logs - top)
        likelihood = float((counts * (top + np.log(belongs.sum(0)))).sum())
        belongs /= belongs.sum(0)
        if np.abs(belongs - then).max() < 1e-9:
            break
    bad = np.tensordot(share[:-1] / share[:-1].sum(), chances[:-1], 1)
    return belongs[-1], np.stack([bad, chances[-1]]), float(share[-1]), likelihood


def estimate(patterns: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """Posterior, chances and share by the better of both models of bad text: the likelihood less what a model of so
    many numbers gains by chance (half a logarithm of the number of texts for each), among those by which every
    labeller calls bad text bad more often than good text."""
    m, found = patterns.shape[1], []
    for kinds in sorted({1, m}):
        good, chances, share, likelihood = expectation_maximisation(patterns, counts, kinds=kinds)
        numbers = (kinds + 1) * m * 2 + kinds
        found.append((likelihood - numbers / 2 * np.log(max(2.0, counts.sum())), -kinds, good, chances, share))
    # A labeller that calls good text bad more often than bad text is one whose sense the fit has turned around.
    sound = [x for x in found if (x[3][0, :, 0] >= x[3][1, :, 0]).all()]
    return max(sound or found, key=lambda x: x[:2])[2:]


@dataclass
class Scorer:
    """A linear scorer over hashed n-grams and, behind them, the votes (three numbers a labeller)."""

    posterior: dict[int, float]
    weights: np.ndarray
    bias: float
    dims: int

    def features(self, text: str, votes_: int) -> tuple[np.ndarray, np.ndarray]:
        i, n = char_ngrams(text, self.dims)
        v = np.log1p(n)
        m = len(LABELLERS)
        said = self.dims + 3 * np.arange(m) + np.array(unpack(votes_, m))
        return np.concatenate([i, said]), np.concatenate([v / (np.sqrt((v * v).sum()) or 1.0), np.ones(m)])

    def score(self, i: np.ndarray, v: np.ndarray) -> float:
        return float(1 / (1 + np.exp(-np.clip(v @ self.weights[i] + self.bias, -50, 50))))

    def judge(self, text: str | None) -> tuple[float, float]:
        """Posterior of the votes, and score."""
        p = pattern(text)
        if p < 0:
            return 0.0, 0.0
        return self.posterior.get(p, 0.5), self.score(*self.features(text, p))


def train(scorer: Scorer, data: list, seed: int) -> None:
    """Fit the weights to rows of (indices, values, wanted score), in a random order, with rates by coordinate."""
    seen, rng = np.full(len(scorer.weights), 1e-3), np.random.default_rng(seed)
    w, b = scorer.weights, scorer.bias
    for _ in range(EPOCHS):
        for k in rng.permutation(len(data)):
            i, v, y = data[k]
            g = 1 / (1 + np.exp(-np.clip(v @ w[i] + b, -50, 50))) - y
            seen[i] += (g * v) ** 2
            w[i] -= 0.5 * g * v / np.sqrt(seen[i])
            b -= 0.05 * g
    scorer.bias = b


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", sample: int = SAMPLE, dims: int = DIMS, seed: int = 11) -> Scorer:
    """The estimate over the votes on all documents, and a scorer fitted on a sample whose features, at most
    ``sample`` times ``dims`` numbers, reach the driver; whole texts stay where they are."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))

    def patterns(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        for b in batches:
            seen.update(pattern(t.as_py()) for t in b.column(0))
        yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.int32()), pa.array(list(seen.values()), pa.int64())], ["pattern", "n"])

    found = rows.select("text").mapInArrow(patterns, "pattern int, n long").groupBy("pattern").agg(F.sum("n")).where("pattern >= 0").collect()  # at most 3^m rows
    m = len(LABELLERS)
    scorer = Scorer({}, np.zeros(dims + 3 * m), 0.0, dims)
    if not found:
        return scorer
    found.sort()
    good, _, _ = estimate(np.array([unpack(p, m) for p, _ in found]), np.array([n for _, n in found], float))
    scorer.posterior = {p: float(g) for (p, _), g in zip(found, good, strict=True)}

    def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for i, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                p = pattern(t)
                if p >= 0:
                    k, v = scorer.features(t, p)
                    out.append({"doc_id": i, "pattern": p, **packed(k, v)})
            yield pa.RecordBatch.from_pylist(out, pa.schema([("doc_id", pa.int64()), ("pattern", pa.int32()), *PACKED]))

    picked = bounded_sample(rows, "doc_id", sample, seed).mapInArrow(featured, "doc_id long, pattern int, at binary, value binary").collect()
    picked.sort(key=lambda r: (r.doc_id is None, r.doc_id or 0, r.at, r.value))
    train(scorer, [(*unpacked(r), scorer.posterior[r.pattern]) for r in picked], seed)
    return scorer


def score_documents(docs: DataFrame, scorer: Scorer, id_col: str = "doc_id", text_col: str = "text", keep: float = KEEP) -> DataFrame:
    """doc_id, posterior (of good, from the votes alone), score, kept for each document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [scorer.judge(t.as_py()) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([p for p, _ in out], pa.float64()), pa.array([s for _, s in out], pa.float64()), pa.array([s >= keep for _, s in out], pa.bool_())], ["doc_id", "posterior", "score", "kept"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "doc_id long, posterior double, score double, kept boolean")
