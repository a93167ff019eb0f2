"""Quality classifier: naive Bayes support vectors.

Indicators of token unigrams and bigrams are scaled by the log ratio of their
class counts; a linear hinge-loss model is fitted on them by dual coordinate
descent, mixed with the naive Bayes weights, and its margin is turned into a
probability on rows that the descent did not see.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textvec import U, gram_hashes, lowered, span_hashes, text_pieces


@dataclass(frozen=True)
class QualityConfig:
    bits: int = 18  # of the hashed feature space
    fit_rows: int = 6_000  # expected size of the labelled sample that the model is fitted on
    calibrate: float = 0.25  # share of the sample that sets the probability scale
    smooth: float = 1.0
    c: float = 1.0  # cost of a violated margin
    mixing: float = 0.25  # weight of the interpolation between mean weight and own weight
    epochs: int = 12
    cut: float = 0.3  # predicted 1 from this score on


def token_bounds(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs of letters, of digits, of one kind of other sign; white space parts them."""
    kind = np.full(256, 3, np.uint8)
    kind[[0x20, 9, 10, 11, 12, 13]] = 0
    kind[48:58] = 2
    kind[65:91] = 1
    kind[97:123] = 1
    kind[128:] = 1
    k = kind[data]
    edge = np.ones(len(k), bool)
    edge[1:] = k[1:] != k[:-1]
    edge[off[:-1][off[:-1] < len(k)]] = True
    bounds = np.flatnonzero(edge)
    ends = np.append(bounds[1:], len(k))
    real = k[bounds] != 0
    starts, ends = bounds[real], ends[real]
    return starts, ends, np.searchsorted(starts, off)


def features(column: pa.Array, bits: int):
    """Yield (row, distinct feature indices) for each text: hashed tokens, bigrams, and shapes."""
    shift = U(64 - bits)
    for lo, hi, raw, off in text_pieces(column):
        data = lowered(raw)
        starts, ends, at = token_bounds(raw, off)
        upper = np.zeros(len(raw) + 1, np.int64)
        np.cumsum(data != raw, out=upper[1:])
        h = span_hashes(data, starts, ends)
        one = (h >> shift).astype(np.int64)
        two = (gram_hashes(h, 2) >> shift).astype(np.int64)
        loud = (ends - starts > 1) & (upper[ends] - upper[starts] == ends - starts)
        for k in range(hi - lo):
            a, b = int(at[k]), int(at[k + 1])
            shape = [hash_shape(1, 0)]
            if b > a:
                shape.append(hash_shape(2, int(10 * loud[a:b].mean())))
                shape.append(hash_shape(3, int(np.log2(b - a))))
                # Bigrams of one token twice are one feature, by their share.
                shape.append(hash_shape(4, int(10 * (h[a : b - 1] == h[a + 1 : b]).mean()) if b - a > 1 else 0))
            parts = [one[a:b], two[a : b - 1] if b > a else one[:0], np.array(shape, np.int64) & ((1 << bits) - 1)]
            yield lo + k, np.unique(np.concatenate(parts))


def hash_shape(kind: int, value: int) -> int:
    return (kind * 0x9E3779B1 + value * 0x85EBCA6B + 0x27D4EB2F) >> 3


@dataclass
class NbSvm:
    weights: np.ndarray  # of features, log ratios included
    bias: float
    slope: float
    shift: float

    def margin(self, idx: np.ndarray) -> float:
        return float(self.weights[idx].sum() / np.sqrt(len(idx)) + self.bias)

    def score(self, margins: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * margins + self.shift, -40, 40)))


def dual_descent(x: list[np.ndarray], y: np.ndarray, r: np.ndarray, cfg: QualityConfig) -> tuple[np.ndarray, float]:
    """Linear hinge loss by dual coordinate descent; a row's features are r[idx] over the root of its size."""
    w, bias = np.zeros(len(r)), 0.0
    alpha = np.zeros(len(x))
    rows = [r[i] / np.sqrt(len(i)) for i in x]
    norm = np.array([v @ v + 1.0 for v in rows])
    weight = np.where(y > 0, 1.0, (y > 0).sum() / max(1, (y < 0).sum()))  # both classes count alike
    order = np.random.default_rng(7)
    for _ in range(cfg.epochs):
        worst = 0.0
        for i in order.permutation(len(x)):
            g = y[i] * (w[x[i]] @ rows[i] + bias) - 1
            new = min(max(alpha[i] - g / norm[i], 0.0), cfg.c * weight[i])
            step = (new - alpha[i]) * y[i]
            if step:
                w[x[i]] += step * rows[i]
                bias += step
                worst = max(worst, abs(step))
                alpha[i] = new
        if worst < 1e-3:
            break
    return w, bias


def fit(x: list[np.ndarray], labels: np.ndarray, cfg: QualityConfig = QualityConfig()) -> NbSvm:
    """Fit on rows of feature indices and labels 0/1. One class alone gives its constant score."""
    labels = np.asarray(labels)
    size = 1 << cfg.bits
    if len(x) < 8 or labels.min(initial=1) == labels.max(initial=0):
        rate = (labels.sum() + 1) / (len(labels) + 2)
        return NbSvm(np.zeros(size), 0.0, 0.0, float(np.log(rate / (1 - rate))))
    held = np.arange(len(x)) % round(1 / cfg.calibrate) == 0
    fit_rows = [i for i in range(len(x)) if not held[i]]
    p, q = np.full(size, cfg.smooth), np.full(size, cfg.smooth)
    for i in fit_rows:
        (p if labels[i] else q)[x[i]] += 1
    r = np.log((p / p.sum()) / (q / q.sum()))
    y = np.where(labels > 0, 1.0, -1.0)
    w, bias = dual_descent([x[i] for i in fit_rows], y[fit_rows], r, cfg)
    w = cfg.mixing * w + (1 - cfg.mixing) * np.abs(w).mean()
    model = NbSvm(w * r, bias, 1.0, 0.0)
    m = np.array([model.margin(x[i]) for i in np.flatnonzero(held)])
    t = labels[held]
    if t.min() == t.max():
        return model
    # Logistic scale by Newton steps, with the usual smoothed targets.
    target = np.where(t > 0, (t.sum() + 1) / (t.sum() + 2), 1 / ((1 - t).sum() + 2))
    ab = np.array([1.0, 0.0])
    design = np.stack([m, np.ones_like(m)], 1)
    for _ in range(50):
        s = 1 / (1 + np.exp(-np.clip(design @ ab, -30, 30)))
        grad = design.T @ (s - target) + 1e-3 * ab
        hess = (design * (s * (1 - s))[:, None]).T @ design + 1e-3 * np.eye(2)
        step = np.linalg.solve(hess, grad)
        ab = ab - np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    # The margin that parts the calibration rows best, midway in its gap, is where the score meets the cut.
    order = np.argsort(m, kind="stable")
    ones = np.append(0, np.cumsum(t[order]))
    right = np.arange(len(m) + 1) - ones + (ones[-1] - ones)  # zeros below and ones above each split
    best = np.flatnonzero(right == right.max())
    k = int(best[len(best) // 2])
    at = float(m[order[0]] - 1 if k == 0 else m[order[-1]] + 1 if k == len(m) else (m[order[k - 1]] + m[order[k]]) / 2)
    slope = max(float(ab[0]), 1e-3)
    return NbSvm(model.weights, bias, slope, float(np.log(cfg.cut / (1 - cfg.cut))) - slope * at)


def train(docs: DataFrame, labels: DataFrame, cfg: QualityConfig = QualityConfig(), id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> NbSvm:
    """Fit on the whole texts of a hash sample of about cfg.fit_rows labelled rows; the sample's size does not grow with the data."""
    labels = labels.select(F.col(id_col).alias("k"), F.col(label_col).alias("y")).where("k is not null and y is not null").dropDuplicates(["k"])
    n = labels.count()
    share = int(cfg.fit_rows / max(n, 1) * (1 << 24))
    chosen = labels if n <= cfg.fit_rows else labels.where(F.pmod(F.xxhash64("k", F.lit(11)), F.lit(1 << 24)) < share)
    docs = docs.select(F.col(id_col).alias("k"), F.coalesce(text_col, F.lit("")).alias("t"))
    # About fit_rows small rows, whatever the input: a proven bound, hence a broadcast.
    sample = docs.join(F.broadcast(chosen), "k").select("k", "y", "t")

    def run(batches):
        for b in batches:
            for row, idx in features(b.column(2), cfg.bits):
                yield pa.RecordBatch.from_arrays([b.column(0).slice(row, 1), b.column(1).slice(row, 1).cast(pa.int64()), pa.array([idx], pa.list_(pa.int64()))], names=["k", "y", "x"])

    rows = sample.mapInArrow(run, "k long, y long, x array<long>").toArrow().sort_by("k")
    x = [np.asarray(v.values) for v in rows.column("x").combine_chunks()] if rows.num_rows else []
    return fit(x, rows.column("y").to_numpy(), cfg)


def _margins(model: NbSvm, cfg: QualityConfig):
    """Arrow texts -> scores."""
    own = NbSvm(model.weights.astype(np.float32), model.bias, model.slope, model.shift)

    def run(column: pa.Array) -> np.ndarray:
        m = np.zeros(len(column))
        for row, idx in features(column, cfg.bits):
            m[row] = own.margin(idx)
        return own.score(m)

    return run


def _score(model: NbSvm, cfg: QualityConfig):
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64()), ("predicted", pa.int32())])
    own_score = _margins(model, cfg)

    def run(batches):
        for b in batches:
            s = own_score(b.column(1))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(s), pa.array((s >= cfg.cut).astype(np.int32))], schema=schema)

    return run


def score(docs: DataFrame, model: NbSvm, cfg: QualityConfig = QualityConfig(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, score (0 to 1), predicted (1 from cfg.cut on).

    Null texts count as empty and get the score of a text without tokens; rows
    that repeat an id stay apart; an id may be null. An empty table gives no rows.
    """
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return docs.mapInArrow(_score(model, cfg), "doc_id long, score double, predicted int")


def keep_good(docs: DataFrame, model: NbSvm, cfg: QualityConfig = QualityConfig(), text_col: str = "text") -> DataFrame:
    """The rows of docs that are predicted 1, whole and in their columns; no shuffle."""
    own_score = _margins(model, cfg)

    def run(batches):
        for b in batches:
            keep = own_score(b.column(b.schema.get_field_index(text_col))) >= cfg.cut
            yield b.filter(pa.array(keep))

    return docs.mapInArrow(run, docs.schema)


def held_out(id_col="doc_id"):
    """The fixed fold: crc32 of the id as text, modulo 5, is 0."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0, F.lit(False))
