"""Operator 2: quality classifier, an additive model with pairwise interactions.

Text features are binned; cyclic boosting visits the features in turn and adds a shallow tree over the bins of one
feature to that feature's lookup table, on the logistic gradient. The pairs whose 2 x 2 cuts explain most of the
remaining gradient get tables of their own, boosted the same way. A score is the sum of table cells. Training uses at
most SAMPLE labelled rows, chosen by hash (the documented bound); scoring covers every row in one pass without a shuffle.

Edge cases: null and empty texts have all features zero and are scored like any text; null labels are not learnt from;
an id with several labels counts by its greatest; without labels of both kinds every score is the share of ones
(0.5 without any); empty tables give empty results. Labels, lang, source and doc_id are never inputs of a score.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass, field
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import utf8

#: Labelled rows used for training, at most.
SAMPLE = 24_000
CUT = 0.7
BINS = 32
PAIR_BINS = 8

FEATURES = (
    "log_words", "word_length", "word_length_spread", "upper_share", "digit_share", "punctuation_share", "symbol_share", "pipe_rate", "bang_rate", "stop_rate",
    "distinct_share", "top_word_share", "neighbour_repeat", "pair_distinct", "log_lines", "words_per_line", "line_repeat", "sentence_rate", "capital_words", "long_words", "compression", "non_ascii_share",
)
_UPPER = bytes(range(65, 91))
_DIGIT = bytes(range(48, 58))
_HIGH = bytes(range(128, 256))
_PUNCT = b".,;:!?'\"()-"
_SYMBOL = b"#*$%&|<>@^~_=+{}[]\\/"


def features(raw: bytes) -> list[float]:
    """Of a whole text, in the order of FEATURES."""
    words = raw.split()
    n, size = len(words), len(raw)
    if not n:
        return [0.0] * len(FEATURES)
    share = lambda chars: (size - len(raw.translate(None, chars))) / size
    lengths = np.fromiter(map(len, words), np.float64, n)
    index: dict[bytes, int] = {}
    ids = np.fromiter((index.setdefault(w, len(index)) for w in words), np.int64, n)
    counts = np.bincount(ids)
    pairs = ids[:-1] * len(index) + ids[1:]
    lines = [x for x in raw.split(b"\n") if x.strip()]
    packed = len(zlib.compress(raw, 1))
    return [
        np.log1p(n), lengths.mean(), lengths.std(), share(_UPPER), share(_DIGIT), share(_PUNCT), share(_SYMBOL), raw.count(b"|") / n, raw.count(b"!!") / n, float((lengths <= 3).mean()),
        len(index) / n, counts.max() / n, float((ids[1:] == ids[:-1]).mean()) if n > 1 else 0.0, len(np.unique(pairs)) / max(n - 1, 1), np.log1p(len(lines)), n / len(lines), 1 - len(set(lines)) / len(lines), raw.count(b". ") / n, sum(map(bytes.istitle, words)) / n, float((lengths >= 12).mean()), packed / size, share(_HIGH),
    ]


@dataclass
class AdditiveModel:
    base: float = 0.0
    edges: list = field(default_factory=list)
    tables: list = field(default_factory=list)
    pairs: list = field(default_factory=list)
    pair_edges: list = field(default_factory=list)
    pair_tables: list = field(default_factory=list)

    def score(self, x: np.ndarray) -> np.ndarray:
        """Chances of label 1 for rows of features: bins looked up and added."""
        z = np.full(len(x), self.base)
        for j, (e, t) in enumerate(zip(self.edges, self.tables)):
            z += t[np.searchsorted(e, x[:, j], side="right")]
        for (a, b), t in zip(self.pairs, self.pair_tables):
            z += t[np.searchsorted(self.pair_edges[a], x[:, a], side="right"), np.searchsorted(self.pair_edges[b], x[:, b], side="right")]
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _cuts(x: np.ndarray, bins: int) -> np.ndarray:
    return np.unique(np.quantile(x, np.linspace(0, 1, bins + 1)[1:-1]))


def _tree(g: np.ndarray, h: np.ndarray, leaves: int, ridge: float = 1.0) -> np.ndarray:
    """Value of each bin under the best cuts of the bins into at most `leaves` runs, taken one cut at a time."""
    bounds = [0, len(g)]
    cg, ch = np.append(0, np.cumsum(g)), np.append(0, np.cumsum(h))
    worth = lambda s, w: s * s / (w + ridge)
    for _ in range(leaves - 1):
        best = (1e-9, None)
        for a, b in zip(bounds, bounds[1:]):
            if b - a < 2:
                continue
            at = np.arange(a + 1, b)
            gain = worth(cg[at] - cg[a], ch[at] - ch[a]) + worth(cg[b] - cg[at], ch[b] - ch[at]) - worth(cg[b] - cg[a], ch[b] - ch[a])
            k = int(np.argmax(gain))
            if gain[k] > best[0]:
                best = (gain[k], int(at[k]))
        if best[1] is None:
            break
        bounds = sorted([*bounds, best[1]])
    out = np.zeros(len(g))
    for a, b in zip(bounds, bounds[1:]):
        out[a:b] = (cg[b] - cg[a]) / (ch[b] - ch[a] + ridge)
    return out


def _quadrants(g: np.ndarray, h: np.ndarray, ridge: float = 1.0) -> tuple[float, np.ndarray]:
    """The best cut of both axes of a pair's grid: gain and cell values."""
    cg, ch = g.cumsum(0).cumsum(1), h.cumsum(0).cumsum(1)
    tg, th = cg[-1, -1], ch[-1, -1]
    a, b = cg[:-1, :-1], ch[:-1, :-1]
    rg, rh, dg, dh = cg[:-1, -1:], ch[:-1, -1:], cg[-1:, :-1], ch[-1:, :-1]
    cells = [(a, b), (rg - a, rh - b), (dg - a, dh - b), (tg - rg - dg + a, th - rh - dh + b)]
    gain = sum(s * s / (w + ridge) for s, w in cells)
    if not gain.size:
        return 0.0, np.zeros_like(g)
    i, j = np.unravel_index(int(np.argmax(gain)), gain.shape)
    v = [s[i, j] / (w[i, j] + ridge) for s, w in cells]
    out = np.empty_like(g)
    out[: i + 1, : j + 1], out[: i + 1, j + 1 :], out[i + 1 :, : j + 1], out[i + 1 :, j + 1 :] = v
    return float(gain[i, j] - tg * tg / (th + ridge)), out


def fit(x: np.ndarray, y: np.ndarray, rounds: int = 150, pair_rounds: int = 60, pairs: int = 8, rate: float = 0.1, leaves: int = 3) -> AdditiveModel:
    n = len(y)
    mean = float(y.mean()) if n else 0.5
    if n == 0 or mean in (0.0, 1.0):
        mean = min(max(mean, 1e-6), 1 - 1e-6)
        return AdditiveModel(base=float(np.log(mean / (1 - mean))))
    m = AdditiveModel(base=float(np.log(mean / (1 - mean))))
    m.edges = [_cuts(x[:, j], BINS) for j in range(x.shape[1])]
    bins = [np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(m.edges)]
    m.tables = [np.zeros(len(e) + 1) for e in m.edges]
    z = np.full(n, m.base)
    grad = lambda: (y - (p := 1 / (1 + np.exp(-z))), p * (1 - p))
    for _ in range(rounds):
        for j, b in enumerate(bins):
            g, h = grad()
            size = len(m.tables[j])
            step = rate * _tree(np.bincount(b, g, size), np.bincount(b, h, size), leaves)
            m.tables[j] += step
            z += step[b]
    m.pair_edges = [_cuts(x[:, j], PAIR_BINS) for j in range(x.shape[1])]
    coarse = [np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(m.pair_edges)]
    sizes = [len(e) + 1 for e in m.pair_edges]
    grid = lambda i, j, v: np.bincount(coarse[i] * sizes[j] + coarse[j], v, sizes[i] * sizes[j]).reshape(sizes[i], sizes[j])
    g, h = grad()
    ranked = sorted(((_quadrants(grid(i, j, g), grid(i, j, h))[0], i, j) for i, j in combinations(range(x.shape[1]), 2)), reverse=True)[:pairs]
    m.pairs = [(i, j) for _, i, j in ranked]
    m.pair_tables = [np.zeros((sizes[i], sizes[j])) for i, j in m.pairs]
    for _ in range(pair_rounds):
        for k, (i, j) in enumerate(m.pairs):
            g, h = grad()
            step = rate * _quadrants(grid(i, j, g), grid(i, j, h))[1]
            m.pair_tables[k] += step
            z += step[coarse[i], coarse[j]]
    return m


def held_out():
    """Column: the id's rows are kept from training."""
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(4)) == 2, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, sample: int = SAMPLE) -> tuple[np.ndarray, np.ndarray]:
    """Features and labels of at most `sample` labelled documents, those of the least hashes."""
    known = labels.filter(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & ~held_out()).groupBy("doc_id").agg(F.max(label).cast("int").alias("y"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    texts = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")

    def run(batches):
        for b in batches:
            rows = [features(t) for t in utf8(b.column("text"))]
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), b.column("y"), pa.array(rows, pa.list_(pa.float64()))], ["doc_id", "y", "x"])

    got = texts.mapInArrow(run, "doc_id bigint, y int, x array<double>").toArrow().sort_by("doc_id")
    y = np.array(got["y"].to_pylist(), dtype=np.float64)
    return np.array(got["x"].to_pylist(), dtype=np.float64).reshape(len(y), len(FEATURES)), y


def score(docs: DataFrame, labels: DataFrame, label: str = "quality", sample: int = SAMPLE, cut: float = CUT) -> DataFrame:
    """(doc_id, held_out, score, predicted) for each row of docs."""
    model = docs.sparkSession.sparkContext.broadcast(fit(*training_rows(docs, labels, label, sample)))

    def run(batches):
        for b in batches:
            x = np.array([features(t) for t in utf8(b.column("text"))], dtype=np.float64).reshape(-1, len(FEATURES))
            s = model.value.score(x)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("held_out"), pa.array(s), pa.array((s >= cut).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text", held_out().alias("held_out")).mapInArrow(run, f"doc_id {kind}, held_out boolean, score double, predicted int")
