"""Quality classifier: naive Bayes support vectors.

Texts become indicators of byte n-grams and of pairs of word shapes, hashed to `DIMS` columns. Each
indicator is scaled by its log-count ratio between the classes, rows are brought to unit length, and a linear hinge-loss
model is fitted by dual coordinate descent. Scores are calibrated by a logistic curve on rows left out
of the fit. The model is fitted on at most `MOST_ROWS` labelled rows (those of the smallest hash of
doc_id); scoring reads every text whole and broadcasts `DIMS` floats.

Defined cases: a null text is empty and gets the score of no indicators; documents with null doc_id are
scored and counted as held out only by the hash of the empty string; rows with a null label, and documents that
are labelled both ways, are not learned from; repeated rows get equal scores; with one class or no labels at all the score is the share
of label 1 (0.5 without any); an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corekb.llm import scan

DIMS = 1 << 18
#: Labelled rows that the model is fitted on, at most.
MOST_ROWS = 6000
EPOCHS = 8
PENALTY = 1.0


def held_out() -> Column:
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 4 == 2


def indicators(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row and column of each distinct indicator of a group of texts, in order of rows."""
    n = len(data)
    row = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    keys, rows = [], []
    values = scan.BYTE_VALUES[0][data]
    for size, odd in ((1, 3), (2, 5), (3, 7)):
        if n >= size:
            code = np.zeros(n - size + 1, dtype=np.uint64)
            for k in range(size):
                code = code * np.uint64(0x9E3779B97F4A7C15) + values[k : n - size + 1 + k]
            inside = row[: n - size + 1] == row[size - 1 :]
            keys.append(scan.mix(code + np.uint64(odd))[inside])
            rows.append(row[: n - size + 1][inside])
    starts, ends, first = scan.word_bounds(data, bounds, scan.NOT_BLANK)
    if len(starts):
        upper = np.concatenate([[0], np.cumsum((data >= 65) & (data <= 90))])
        letter = np.concatenate([[0], np.cumsum(scan.ALNUM[data])])
        size = ends - starts
        caps, plain = upper[ends] - upper[starts], letter[ends] - letter[starts]
        shape = np.minimum(size, 15) * 12 + np.where(caps == 0, 0, np.where(caps == 1, 1, np.where(caps >= plain, 3, 2))) * 3 + np.where(plain == size, 0, np.where(size - plain == 1, 1, 2))
        owner = np.repeat(np.arange(len(bounds) - 1), np.diff(first))
        hashes = scan.word_hashes(data, starts, ends)
        again = np.zeros(len(starts), dtype=np.int64)
        again[1:] = (hashes[1:] == hashes[:-1]) & (owner[1:] == owner[:-1])
        before = np.concatenate([[0], shape[:-1]])
        before[first[:-1][np.diff(first) > 0]] = 255
        keys.append(scan.mix((shape * 4096 + before * 2 + again).astype(np.uint64) + np.uint64(1 << 40)))
        rows.append(owner)
        # Repetition and length, in steps: a text's share of repeated words and the order of its size.
        total = np.diff(first)
        some = np.flatnonzero(total > 0)
        pair = hashes.copy()
        pair[1:] = scan.mix(hashes[1:] ^ (hashes[:-1] * np.uint64(31)))
        order = np.lexsort((pair, owner))
        twice = np.zeros(len(pair), dtype=np.int64)
        twice[order[1:]] = (pair[order[1:]] == pair[order[:-1]]) & (owner[order[1:]] == owner[order[:-1]])
        share = np.bincount(owner, weights=twice, minlength=len(bounds) - 1)[some] * 10 // total[some]
        for base, what in ((1 << 41, share), (1 << 42, np.log2(total[some]))):
            keys.append(scan.mix(what.astype(np.uint64) + np.uint64(base)))
            rows.append(some)
    if not keys:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    both = np.unique(np.concatenate(rows).astype(np.int64) * DIMS + (np.concatenate(keys) & np.uint64(DIMS - 1)).astype(np.int64))
    return both // DIMS, both % DIMS


class Model:
    """weights: of each indicator; a text's margin is their sum over the root of its number of squares, plus bias."""

    def __init__(self, weights: np.ndarray, squares: np.ndarray, bias: float, slope: float, shift: float) -> None:
        self.weights, self.squares, self.bias, self.slope, self.shift = weights, squares, bias, slope, shift

    def scores(self, data: np.ndarray, bounds: np.ndarray) -> np.ndarray:
        rows, cols = indicators(data, bounds)
        n = len(bounds) - 1
        length = np.sqrt(np.bincount(rows, weights=self.squares[cols], minlength=n))
        margin = np.bincount(rows, weights=self.weights[cols], minlength=n) / np.maximum(length, 1e-9) + self.bias
        return 1 / (1 + np.exp(-np.clip(self.slope * margin + self.shift, -30, 30)))


def descend(rows: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, dims: int, cost: np.ndarray, epochs: int = EPOCHS, seed: int = 5) -> tuple[np.ndarray, float]:
    """Dual coordinate descent for the L1-loss linear support vector machine with a bias column; rows of (columns, values)."""
    w, bias = np.zeros(dims), 0.0
    alpha, norms = np.zeros(len(rows)), np.array([float(v @ v) + 1.0 for _, v in rows])
    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        for i in rng.permutation(len(rows)):
            cols, vals = rows[i]
            gradient = y[i] * (float(w[cols] @ vals) + bias) - 1.0
            new = min(max(alpha[i] - gradient / norms[i], 0.0), cost[i])
            if new != alpha[i]:
                step = (new - alpha[i]) * y[i]
                w[cols] += step * vals
                bias += step
                alpha[i] = new
    return w, bias


def fit(sample: list[tuple[np.ndarray, int]]) -> Model:
    """From (columns, label) of each sampled row."""
    labels = np.array([q for _, q in sample])
    if len(set(labels.tolist())) < 2:
        share = float(labels.mean()) if len(labels) else 0.5
        share = min(max(share, 1e-6), 1 - 1e-6)
        return Model(np.zeros(DIMS), np.zeros(DIMS), 0.0, 1.0, float(np.log(share / (1 - share))))
    counts = {q: np.ones(DIMS) for q in (0, 1)}
    for cols, q in sample:
        counts[q][cols] += 1
    ratio = np.log(counts[1] / counts[1].sum()) - np.log(counts[0] / counts[0].sum())
    y = np.where(labels == 1, 1.0, -1.0)
    rows = []
    for cols, _ in sample:
        vals = ratio[cols]
        rows.append((cols, vals / max(float(np.sqrt(vals @ vals)), 1e-9)))
    cost = np.where(labels == 1, len(labels) / 2 / (labels == 1).sum(), len(labels) / 2 / (labels == 0).sum()) * PENALTY
    # Calibrate on the fifth rows of a fit without them; then fit on all.
    out = np.arange(len(rows)) % 5 == 4
    slope, shift = 4.0, 0.0
    if len(set(labels[~out].tolist())) == 2 and out.sum() >= 10:
        w, b = descend([r for r, o in zip(rows, out, strict=True) if not o], y[~out], DIMS, cost[~out])
        margins = np.array([float(w[c] @ v) + b for (c, v), o in zip(rows, out, strict=True) if o])
        slope, shift = platt(margins, labels[out])
    w, b = descend(rows, y, DIMS, cost)
    return Model(w * ratio, ratio * ratio, b, slope, shift)


def platt(margins: np.ndarray, labels: np.ndarray) -> tuple[float, float]:
    """Slope and shift of a logistic curve, by Newton's method with smoothed targets."""
    up, down = (labels == 1).sum(), (labels == 0).sum()
    t = np.where(labels == 1, (up + 1) / (up + 2), 1 / (down + 2))
    a, b = 2.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * margins + b, -30, 30)))
        g = np.array([((p - t) * margins).sum(), (p - t).sum()])
        v = p * (1 - p)
        h = np.array([[(v * margins * margins).sum() + 1e-3, (v * margins).sum()], [(v * margins).sum(), v.sum() + 1e-3]])
        step = np.linalg.solve(h, g)
        a, b = a - step[0], b - step[1]
        if abs(step).max() < 1e-6:
            break
    return max(float(a), 0.1), float(b)


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", most: int = MOST_ROWS) -> Model:
    chosen = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out()).select("doc_id", F.col(label).cast("int").alias("y")).groupBy("doc_id").agg(F.min("y").alias("y"), F.max("y").alias("most")).where("y = most").drop("most").orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    # The sample has `most` rows of two numbers at most, so it may be broadcast.
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, bounds = scan.texts(batch)
            cols = []
            for a, b in scan.groups(bounds):
                r, c = indicators(data[bounds[a] : bounds[b]], bounds[a : b + 1] - bounds[a])
                cuts = np.searchsorted(r, np.arange(1, b - a))
                cols += [x.astype(np.int32).tobytes() for x in np.split(c, cuts)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(cols, pa.binary())], names=["doc_id", "y", "cols"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    found = rows.select("doc_id", "text", "y").mapInArrow(run, f"doc_id {kind}, y int, cols binary").collect()
    found.sort(key=lambda r: (str(r[0]), bytes(r[2])))
    return fit([(np.frombuffer(r[2], dtype=np.int32), r[1]) for r in found])


def score(docs: DataFrame, model: Model, threshold: float = 0.7) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in batches:
            data, bounds = scan.texts(batch)
            parts = [model.scores(data[bounds[a] : bounds[b]], bounds[a : b + 1] - bounds[a]) for a, b in scan.groups(bounds, 1 << 19)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.concatenate(parts or [np.zeros(0)]))], names=["doc_id", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    scored = docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, score double")
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def op5_quality_classifier(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return score(docs, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
