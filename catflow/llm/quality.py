"""Text quality by a generalised additive model with pairwise interactions.

Each feature is cut into bins; cyclic boosting visits one feature after another and adds a small step of a tree of at
most three leaves, fitted to the gradient in the bins, to the feature's lookup table. The pairs whose four quadrants
explain most of what is left get tables of their own, boosted in the same way. A score is the logistic of a sum of
looked-up values, so every feature's and pair's share can be read from its table.

The model is learned from at most `max_rows` labelled rows, picked by the hash of their ids. Every whole text is scored;
null and empty texts have the features of an empty text, null ids and repeated rows are scored like others, row by row, and
other columns are left out. Rows with a null id or label teach nothing; of several labels of one id the greatest counts.
Without two labels in the sample all scores are the share of
label 1 (0.5 if there is no label).
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.llm.common import fold, lean, ship, slabs, table, utf8_column

NAMES = ["log_bytes", "word_length", "upper_share", "digit_share", "exclaim_per_word", "mark_per_word", "pipe_per_word", "stop_per_word", "comma_per_word", "wide_share", "log_line", "repeated_lines", "distinct_words", "common_word", "short_words", "bracket_per_word"]
_KINDS = 12


def _byte_kinds() -> np.ndarray:
    kinds = np.full(256, 11, np.uint8)
    for group, chars in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b"!?", b"#$%&*+=@^_~\\/", b"|", b".:;", b",", b" \t\r\x0b\x0c", b"\n", b"()[]{}<>\"'")):
        for c in chars:
            kinds[c] = group
    return kinds


KINDS = _byte_kinds()


def features(texts: pa.Array) -> np.ndarray:
    """One row of numbers for each text, in the order of NAMES."""
    raw, offsets = utf8_column(texts)
    out = np.zeros((len(texts), len(NAMES)))
    for a, b in slabs(np.diff(offsets)):
        data, size = raw[offsets[a] : offsets[b]], np.diff(offsets[a : b + 1])
        row = np.repeat(np.arange(b - a, dtype=np.int32), size)
        count = np.bincount(row * _KINDS + KINDS[data], minlength=(b - a) * _KINDS).reshape(-1, _KINDS).astype(float)
        for i in range(a, b):
            text = raw[offsets[i] : offsets[i + 1]].tobytes()
            words = text.split()
            n, k = len(words), count[i - a]
            total = max(len(text), 1)
            lines = [x for x in text.split(b"\n") if x]
            bag = dict.fromkeys(words, 0)
            for w in words:
                bag[w] += 1
            letters = max(k[0] + k[1], 1)
            per = max(n, 1)
            out[i] = (np.log1p(len(text)), (total - k[8] - k[9]) / per, k[1] / letters, k[2] / total, k[3] / per, k[4] / per, k[5] / per, k[6] / per, k[7] / per, k[11] / total, np.log1p(total / max(len(lines), 1)), 1 - len(set(lines)) / max(len(lines), 1), len(bag) / per, max(bag.values(), default=0) / per, sum(c for w, c in bag.items() if len(w) < 4) / per, k[10] / per)
    return out


@dataclass
class AdditiveModel:
    cuts: list[np.ndarray] = field(default_factory=list)
    tables: list[np.ndarray] = field(default_factory=list)
    pairs: list[tuple[int, int, np.ndarray]] = field(default_factory=list)
    base: float = 0.0

    def bins(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(c, x[:, j], side="right") for j, c in enumerate(self.cuts)], axis=1) if self.cuts else np.zeros((len(x), 0), int)

    def margin(self, x: np.ndarray) -> np.ndarray:
        b = self.bins(x)
        out = np.full(len(x), self.base)
        for j, values in enumerate(self.tables):
            out += values[b[:, j]]
        for i, j, grid in self.pairs:
            out += grid[b[:, i], b[:, j]]
        return out

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margin(x), -40, 40)))


def _leaf(g, h, ridge=1.0):
    return -g / (h + ridge)


def _worth(g, h, ridge=1.0):
    return g * g / (h + ridge)


def _shallow(g: np.ndarray, h: np.ndarray, leaves: int = 3) -> np.ndarray:
    """Steps of the best tree over ordered bins with gradient sums g and curvature sums h."""
    edges = [0, len(g)]
    cg, ch = np.concatenate([[0], np.cumsum(g)]), np.concatenate([[0], np.cumsum(h)])
    for _ in range(leaves - 1):
        best = (1e-9, 0)
        for lo, hi in zip(edges[:-1], edges[1:], strict=True):
            if hi - lo > 1:
                at = np.arange(lo + 1, hi)
                gain = _worth(cg[at] - cg[lo], ch[at] - ch[lo]) + _worth(cg[hi] - cg[at], ch[hi] - ch[at]) - _worth(cg[hi] - cg[lo], ch[hi] - ch[lo])
                top = int(np.argmax(gain))
                best = max(best, (float(gain[top]), int(at[top])))
        if not best[1]:
            break
        edges = sorted([*edges, best[1]])
    out = np.zeros(len(g))
    for lo, hi in zip(edges[:-1], edges[1:], strict=True):
        out[lo:hi] = _leaf(cg[hi] - cg[lo], ch[hi] - ch[lo])
    return out


def _quadrants(g: np.ndarray, h: np.ndarray) -> tuple[float, np.ndarray]:
    """Best tree of two levels over a grid: a cut of the rows and one of the columns, four leaves."""
    pad = lambda x: np.pad(np.cumsum(np.cumsum(x, 0), 1), ((1, 0), (1, 0)))
    cg, ch = pad(g), pad(h)
    r, c = np.arange(1, g.shape[0]), np.arange(1, g.shape[1])
    if not len(r) or not len(c):
        return 0.0, np.zeros_like(g)

    def corners(x):
        q = x[np.ix_(r, c)]
        left, top, whole = x[np.ix_(r, [x.shape[1] - 1])], x[np.ix_([x.shape[0] - 1], c)], x[-1, -1]
        return q, left - q, top - q, whole - left - top + q

    parts = list(zip(corners(cg), corners(ch), strict=True))
    gain = sum(_worth(a, b) for a, b in parts) - _worth(cg[-1, -1], ch[-1, -1])
    i, j = np.unravel_index(int(np.argmax(gain)), gain.shape)
    out = np.empty_like(g, dtype=float)
    leaf = [float(_leaf(a[i, j], b[i, j])) for a, b in parts]
    out[: i + 1, : j + 1], out[: i + 1, j + 1 :], out[i + 1 :, : j + 1], out[i + 1 :, j + 1 :] = leaf
    return float(gain[i, j]), out


def fit(x: np.ndarray, y: np.ndarray, bins: int = 32, rounds: int = 120, n_pairs: int = 8, pair_rounds: int = 60, rate: float = 0.15) -> AdditiveModel:
    if not len(y) or y.min() == y.max():
        share = float(y.mean()) if len(y) else 0.5
        return AdditiveModel(base=float(np.log((share + 1e-3) / (1 - share + 1e-3))))
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(x.shape[1])]
    # a value of its own for what is exactly the least (often zero), else rare marks share its bin
    cuts = [np.unique(np.append(c, np.nextafter(x[:, j].min(), np.inf))) for j, c in enumerate(cuts)]
    share = float(y.mean())
    model = AdditiveModel(cuts, [np.zeros(len(c) + 1) for c in cuts], [], float(np.log(share / (1 - share))))
    b = model.bins(x)
    margin = np.full(len(y), model.base)

    def slopes():
        p = 1 / (1 + np.exp(-np.clip(margin, -40, 40)))
        return p - y, p * (1 - p)

    for _ in range(rounds):
        for j, values in enumerate(model.tables):
            g, h = slopes()
            step = rate * _shallow(np.bincount(b[:, j], g, len(values)), np.bincount(b[:, j], h, len(values)))
            values += step
            margin += step[b[:, j]]

    def grid(i, j):
        g, h = slopes()
        shape = (len(model.tables[i]), len(model.tables[j]))
        flat = b[:, i] * shape[1] + b[:, j]
        return np.bincount(flat, g, shape[0] * shape[1]).reshape(shape), np.bincount(flat, h, shape[0] * shape[1]).reshape(shape)

    able = [(_quadrants(*grid(i, j))[0], i, j) for i in range(len(cuts)) for j in range(i)]
    chosen = sorted(able, key=lambda t: (-t[0], t[1], t[2]))[:n_pairs]
    model.pairs = [(i, j, np.zeros((len(model.tables[i]), len(model.tables[j])))) for _, i, j in chosen]
    for _ in range(pair_rounds):
        for i, j, values in model.pairs:
            step = rate * _quadrants(*grid(i, j))[1]
            values += step
            margin += step[b[:, i], b[:, j]]
    return model


def measure(docs: DataFrame) -> DataFrame:
    """doc_id and the array `x` of features of every row; other columns are dropped."""
    ship(docs.sparkSession)

    def run(batches):
        for batch in batches:
            x = features(batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(list(x), pa.list_(pa.float64()))], ["doc_id", "x"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lean(run), "doc_id long, x array<double>")


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", max_rows: int = 16_000) -> AdditiveModel:
    """Fit on at most about max_rows labelled rows."""
    truth = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max(label).cast("int").alias("y"))
    n = truth.count()
    draw = F.crc32(F.concat(F.lit("fit:"), F.col("doc_id").cast("string")).cast("binary")) / F.lit(float(1 << 32))
    picked = truth.where(draw < F.lit(min(1.0, max_rows / max(n, 1))))
    rows = measure(docs.join(F.broadcast(picked.select("doc_id")), "doc_id", "left_semi")).join(F.broadcast(picked), "doc_id").orderBy("doc_id", "x").collect()
    return fit(np.array([r["x"] for r in rows]).reshape(-1, len(NAMES)), np.array([r["y"] for r in rows], float))


def score(docs: DataFrame, model: AdditiveModel) -> DataFrame:
    ship(docs.sparkSession)

    def run(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(model.score(features(batch.column(1))), pa.float64())], ["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lean(run), "doc_id long, score double")


def op5_quality(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    model = train(docs, table(spark, sf_dir, "labels").where(fold("doc_id", 3) != 1))
    return score(docs, model).select("doc_id", (fold("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
