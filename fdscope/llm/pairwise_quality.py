"""Quality scores from pairwise preferences.

Every document marked 1 is preferred to every document marked 0; the log-odds of a preference are the difference of two document scores
(Bradley-Terry), a score is linear in features, so fitting is a logistic loss on feature differences, without an intercept.
Features are shares and means of the text alone (letters, case, digits, symbols, line and word repetition, lengths), each cut into bins at quantiles, so that a
score may rise and fall along a feature. The cut between good and bad is a quantile of the training scores, the one of best balanced accuracy;
scores are then put on 0 to 1 by a logistic curve that passes the threshold at the cut.

Fitting takes a bounded sample of labelled rows (SAMPLE_ROWS, in the order of a hash of doc_id) and PAIRS pairs; scoring is one pass over
all documents without a shuffle.

Defined results: null text counts as empty and gets the score of an empty text; equal texts get equal scores; without labels of both kinds every
score is 0.5; repeated rows give repeated results; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import operator
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fdscope.llm.common import releasing, slices, table, unused, whole_text

SAMPLE_ROWS = 20_000
PAIRS = 60_000
BINS = 12
RIDGE = 2.0
THRESHOLD = 0.3
HELD_OUT_MODULUS = 5
#: Classes of bytes whose shares are features.
CLASSES = (
    b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" ", b"\n\r", b".", b",;:", b"!?", b"#*$%&|<>", b"'\"()[]{}", b"/@_=+-\\~^`",
    bytes(range(128, 256)),
)
SCALARS = ("log_bytes", "mean_word", "distinct_words", "repeated_neighbours", "distinct_lines", "words_per_line", "longest_word")


def _class_matrix() -> np.ndarray:
    m = np.zeros((256, len(CLASSES)))
    for i, c in enumerate(CLASSES):
        m[list(c), i] = 1.0
    return m


_CLASS_OF = _class_matrix()


def features(texts: list[bytes]) -> np.ndarray:
    out = np.zeros((len(texts), len(CLASSES) + len(SCALARS)))
    for row, text in enumerate(texts):
        n = max(1, len(text))
        shares = np.bincount(np.frombuffer(text, np.uint8), minlength=256) @ _CLASS_OF / n
        words, lines = text.split(), text.split(b"\n")
        k = max(1, len(words))
        out[row, : len(CLASSES)] = shares
        out[row, len(CLASSES) :] = (
            np.log1p(len(text)), sum(map(len, words)) / k, len(set(words)) / k, sum(map(operator.eq, words, words[1:])) / k, len(set(lines)) / len(lines), k / len(lines),
            np.log1p(max(map(len, words), default=0)),
        )
    return out


@dataclass(frozen=True)
class Model:
    edges: list[np.ndarray]
    weights: list[np.ndarray]
    cut: float
    slope: float
    quantile: float

    def raw(self, x: np.ndarray) -> np.ndarray:
        total = np.zeros(len(x))
        for i, (e, w) in enumerate(zip(self.edges, self.weights, strict=True)):
            total += w[np.searchsorted(e, x[:, i], side="left")]
        return total

    def scores(self, x: np.ndarray) -> np.ndarray:
        """0 to 1; the threshold is reached exactly at the cut."""
        at = np.log(THRESHOLD / (1 - THRESHOLD))
        return np.round(1 / (1 + np.exp(-np.clip(self.slope * (self.raw(x) - self.cut) + at, -60, 60))), 9)


def fit(x: np.ndarray, good: np.ndarray, pairs: int = PAIRS, bins: int = BINS, ridge: float = RIDGE, seed: int = 7) -> Model | None:
    """Logistic loss on differences of one-hot bin features, by Newton steps; None without both kinds."""
    better, worse = np.flatnonzero(good), np.flatnonzero(~good)
    if not len(better) or not len(worse):
        return None
    edges = [np.unique(np.quantile(x[:, i], np.arange(1, bins) / bins)) for i in range(x.shape[1])]
    starts = np.cumsum([0, *(len(e) + 1 for e in edges)])
    hot = np.zeros((len(x), starts[-1]), np.float64)
    for i, e in enumerate(edges):
        hot[np.arange(len(x)), starts[i] + np.searchsorted(e, x[:, i], side="left")] = 1.0
    rng = np.random.default_rng(seed)
    n = min(pairs, 20 * len(x))
    first, second = rng.choice(better, n), rng.choice(worse, n)
    w = np.zeros(hot.shape[1])
    for _ in range(12):
        s = hot @ w
        p = 1 / (1 + np.exp(np.clip(s[first] - s[second], -40, 40)))  # how wrong each pair still is
        gradient = -ridge * w
        hessian = ridge * np.eye(len(w))
        for at in range(0, n, 8192):
            d = hot[first[at : at + 8192]] - hot[second[at : at + 8192]]
            q = p[at : at + 8192]
            gradient += d.T @ q
            hessian += (d * (q * (1 - q))[:, None]).T @ d
        step = np.linalg.solve(hessian, gradient)
        w += step
        if np.abs(step).max() < 1e-6:
            break
    raw = hot @ w
    order = np.sort(raw)
    levels = min(len(raw), 4000)
    quantiles = np.arange(1, levels) / levels
    cuts = np.quantile(order, quantiles)
    hit = [(((raw >= c) & good).sum() / good.sum() + ((raw < c) & ~good).sum() / (~good).sum(), -abs(q - 0.5)) for c, q in zip(cuts, quantiles, strict=True)]
    best = max(range(len(cuts)), key=hit.__getitem__)
    # half-way to the nearest training scores, so that the cut is off both kinds
    at = int(np.searchsorted(order, cuts[best]))
    cut = float((order[max(0, at - 1)] + order[min(len(order) - 1, at)]) / 2)
    return Model(edges, [w[a:b] for a, b in zip(starts, starts[1:], strict=False)], cut, _slope(raw - cut, good), float(quantiles[best]))


def _slope(x: np.ndarray, good: np.ndarray) -> float:
    """The logistic slope of least loss for scores around the cut, within sensible bounds."""
    slopes = np.geomspace(0.05, 4, 60)
    losses = [np.mean(np.logaddexp(0, np.where(good, -1, 1) * np.clip(a * x + np.log(THRESHOLD / (1 - THRESHOLD)), -60, 60))) for a in slopes]
    return float(slopes[int(np.argmin(losses))])


def held_out() -> Column:
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % HELD_OUT_MODULUS == 0


def learn(docs: DataFrame, labels: DataFrame, most: int = SAMPLE_ROWS) -> Model | None:
    """From at most `most` labelled rows that are not held out."""
    chosen = labels.where("quality is not null and doc_id is not null").where(~held_out()).select(F.col("doc_id").alias("_labelled"), (F.col("quality") == 1).alias("label"))
    chosen = chosen.orderBy(F.xxhash64("_labelled"), "_labelled", "label").limit(most)
    # `most` rows: a bound of the parameter
    sample = docs.select("doc_id", whole_text().alias("text")).join(F.broadcast(chosen), F.col("doc_id") == F.col("_labelled")).select("doc_id", "text", "label")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                x = features(part.column("text").cast(pa.binary()).to_pylist())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("label"), pa.array(list(x))], ["doc_id", "label", "x"])

    rows = sample.mapInArrow(releasing(run), f"doc_id {dict(docs.dtypes)['doc_id']}, label boolean, x array<double>").collect()  # a bounded sample
    rows.sort(key=lambda r: (r.doc_id, r.label, r.x))
    if not rows:
        return None
    return fit(np.array([r.x for r in rows]), np.array([r.label for r in rows], bool))


def with_scores(docs: DataFrame, model: Model | None, score: str = "score", predicted: str = "predicted") -> DataFrame:
    """All columns of `docs`, and score and predicted under these names, which no column may have."""
    if clash := {score, predicted} & set(docs.columns):
        raise ValueError(f"columns {sorted(clash)} are there already; give other names")
    return _scored(docs, model, docs.columns, score, predicted)


def with_scores_only(docs: DataFrame, model: Model | None) -> DataFrame:
    """doc_id, score, predicted; the texts don't come back from Python."""
    return _scored(docs.select("doc_id", "text"), model, ["doc_id"])


def kept_documents(docs: DataFrame, model: Model | None) -> DataFrame:
    """The documents that aren't rejected, with the columns of `docs` as they are, whatever their names."""
    score, predicted = unused(docs.columns, "_score"), unused(docs.columns, "_predicted")
    return with_scores(docs, model, score, predicted).where(F.col(predicted) == 1).select(*docs.columns)


def _scored(rows: DataFrame, model: Model | None, names: list[str], score_name: str = "score", predicted_name: str = "predicted") -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                texts = [t or b"" for t in part.column("text").cast(pa.binary()).to_pylist()]
                score = model.scores(features(texts)) if model else np.full(len(texts), 0.5)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(score), pa.array((score >= THRESHOLD).astype(np.int32))], [*names, score_name, predicted_name])

    return rows.mapInArrow(releasing(run), rows.select(*names).schema.add(score_name, "double").add(predicted_name, "integer"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = learn(docs, table(spark, sf_dir, "labels"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    scored = with_scores_only(rows, model)
    return scored.select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "score", "predicted")
