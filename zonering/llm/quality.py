"""Quality classifier: histogram gradient-boosted trees over document statistics.

Statistics are of the whole text (its bytes and words); no label, language, source or id is among them. The trees are
fitted on the driver to a bounded sample of labelled rows (``sample_rows``, those whose hashed ids are least), with
features in quantile bins, gradients summed by bin, and the best split of each leaf by gain. They are flattened into
arrays of nodes, broadcast, and walked by numpy for all rows of a batch at once.

Defined cases: null and empty texts have statistics of zero and get a score like any other; null labels, and rows with
several labels, are left out of fitting or used once for each label; without rows of both labels all scores are the
share of label 1 (0.5 without any); repeated rows get equal scores; clashing columns are replaced.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import aside, computed, free_names, release, sent, utf8

SAMPLE_ROWS, BINS, TREES, LEAVES, RATE, L2 = 12_000, 64, 60, 12, 0.15, 1.0
SYMBOLS = b"#$%&*|~^_=+<>{}[]\\@/"
STATISTICS = ["bytes", "words", "word_length", "long_words", "upper", "digit", "space", "newline", "high", "stop", "comma", "pipe", "bang", "symbol", "other_punct", "word_variety", "repeated_word", "top_word", "line_variety", "ends_symbol", "line_words", "upper_words"]


def statistics(data: bytes) -> list[float]:
    """The statistics of one text; shares are of its bytes, words or lines."""
    n = len(data)
    if not n:
        return [0.0] * len(STATISTICS)
    counts = np.bincount(np.frombuffer(data, np.uint8), minlength=256)
    share = lambda chars: float(counts[list(chars)].sum()) / n
    words = data.split()
    m = len(words) or 1
    kinds: dict[bytes, int] = {}
    for w in words:
        kinds[w] = kinds.get(w, 0) + 1
    lines = [x for x in data.split(b"\n") if x]
    k = len(lines) or 1
    again = sum(map(bytes.__eq__, words, words[1:]))
    ends = sum(w[-1] in SYMBOLS or w[-2:] == b"!!" for w in kinds)
    return [
        float(np.log1p(n)), float(np.log1p(len(words))), n / m, sum(len(w) > 20 for w in kinds) / (len(kinds) or 1), share(range(65, 91)), share(range(48, 58)), share(b" "), share(b"\n"), float(counts[128:].sum()) / n,
        share(b"."), share(b","), share(b"|"), share(b"!"), share(SYMBOLS), share(b"'\"();:-?"), len(kinds) / m, again / m, max(kinds.values(), default=0) / m, len(set(lines)) / k, ends / (len(kinds) or 1), m / k, sum(map(bytes.isupper, kinds)) / (len(kinds) or 1),
    ]


class Trees:
    """A fitted forest as flat arrays: feature (-1: leaf), threshold, left child (the right one follows it), value."""

    def __init__(self, feature, threshold, left, value, roots, base):
        self.feature, self.threshold, self.left, self.value, self.roots, self.base = feature, threshold, left, value, roots, base

    def scores(self, x: np.ndarray) -> np.ndarray:
        total, rows = np.full(len(x), self.base), np.arange(len(x))
        for root in self.roots:
            at = np.full(len(x), root)
            while True:
                f = self.feature[at]
                inner = f >= 0
                if not inner.any():
                    break
                at = np.where(inner, self.left[at] + (x[rows, np.maximum(f, 0)] > self.threshold[at]), at)
            total += self.value[at]
        return 1 / (1 + np.exp(-np.clip(total, -40, 40)))


def fit(x: np.ndarray, y: np.ndarray, trees: int = TREES, leaves: int = LEAVES, rate: float = RATE, bins: int = BINS, l2: float = L2, least: int = 10) -> Trees:
    """Boosted trees for labels 0 and 1 by logistic loss; best-first growth over histograms of gradients."""
    mean = float(y.mean()) if len(y) else 0.5
    base = float(np.log(max(mean, 1e-6) / max(1 - mean, 1e-6)))
    nodes: list[list[float]] = []  # feature, threshold, left, value
    roots: list[int] = []
    if len(y) and 0 < mean < 1:
        cuts = [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1])) for c in x.T]
        binned = np.stack([np.searchsorted(c, v, "left") for c, v in zip(cuts, x.T)], axis=1)
        columns = x.shape[1]
        flat = binned + np.arange(columns) * bins
        score = np.full(len(y), base)

        def best(rows, g, h):
            """(gain, feature, bin) of the rows' best split."""
            if len(rows) < 2 * least:
                return (0.0, -1, -1)
            keys = flat[rows].ravel()
            shape = (columns, bins)
            gs, hs, ns = (np.bincount(keys, np.repeat(v, columns), columns * bins).reshape(shape).cumsum(axis=1) for v in (g[rows], h[rows], np.ones(len(rows))))
            gt, ht = gs[:, -1:], hs[:, -1:]
            gain = gs**2 / (hs + l2) + (gt - gs) ** 2 / (ht - hs + l2) - gt**2 / (ht + l2)
            gain[(ns < least) | (ns[:, -1:] - ns < least)] = 0
            k = int(gain.argmax())
            return (float(gain.flat[k]), k // bins, k % bins)

        for _ in range(trees):
            p = 1 / (1 + np.exp(-score))
            g, h = p - y, p * (1 - p)
            root = len(nodes)
            roots.append(root)
            nodes.append([-1, 0.0, -1, 0.0])
            rows = np.arange(len(y))
            open_ = {root: (rows, best(rows, g, h))}
            while len(open_) < leaves:
                at = max(open_, key=lambda i: open_[i][1][0])
                rows, (gain, f, b) = open_[at]
                if gain <= 1e-6:
                    break
                del open_[at]
                right = binned[rows, f] > b
                nodes[at][:3] = [f, float(cuts[f][b]), len(nodes)]
                for part in (rows[~right], rows[right]):
                    open_[len(nodes)] = (part, best(part, g, h))
                    nodes.append([-1, 0.0, -1, 0.0])
            for i, (rows, _) in open_.items():
                nodes[i][3] = -rate * float(g[rows].sum() / (h[rows].sum() + l2))
                score[rows] += nodes[i][3]
    a = np.array(nodes or np.zeros((0, 4)), float)
    return Trees(a[:, 0].astype(np.int32), a[:, 1], a[:, 2].astype(np.int32), a[:, 3], roots, base)


def with_statistics(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs without text, with the array ``statistics``."""

    def run(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for batch in texts:
            yield pa.array([statistics(v.as_py() or b"") for v in utf8(batch)], pa.list_(pa.float64()))
            release()

    return free_names(docs, "statistics").withColumn("statistics", computed(run, "array<double>")(text)).drop(text)


def held_out(id_col: str = "doc_id"):
    """Rows that no fit may see: crc32 of the id as text is a multiple of 5."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(1)) % 5 == 0


def fit_quality(docs: DataFrame, labels: DataFrame, label: str = "quality", id_col: str = "doc_id", text: str = "text", sample_rows: int = SAMPLE_ROWS, **kw) -> Trees:
    """Trees fitted to at most sample_rows labelled rows that are not held out; bounded, so that they may be broadcast and collected."""
    known = labels.where(~held_out(id_col) & F.col(label).isin(0, 1) & F.col(id_col).isNotNull()).select(F.col(id_col), F.col(label).cast("int").alias("__label"))
    known = known.orderBy(F.xxhash64(id_col), id_col, "__label").limit(sample_rows)
    rows = with_statistics(docs.select(id_col, text).join(F.broadcast(known), id_col), text).orderBy(F.xxhash64(id_col), id_col, "__label", F.xxhash64("statistics")).limit(sample_rows).collect()
    x = np.array([r.statistics for r in rows], float).reshape(len(rows), len(STATISTICS))
    return fit(x, np.array([r["__label"] for r in rows], float), **kw)


def score_quality(docs: DataFrame, trees: Trees, text: str = "text", threshold: float = 0.3) -> DataFrame:
    """docs with ``score`` (0 to 1; higher: label 1 likelier) and ``predicted`` (1 from the threshold on)."""
    forest = sent(docs.sparkSession, trees)

    def run(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        fitted = pickle.loads(forest.value)
        for batch in texts:
            x = np.array([statistics(v.as_py() or b"") for v in utf8(batch)], float).reshape(len(batch), len(STATISTICS))
            yield pa.array(fitted.scores(x))
            release()

    scored = free_names(docs, "score", "predicted").withColumn("score", computed(run, "double")(text))
    return scored.withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def keep_quality(docs: DataFrame, trees: Trees, text: str = "text", threshold: float = 0.3) -> DataFrame:
    """Rows of docs that the trees accept, in the columns of docs."""
    rows, restore = aside(docs, "score", "predicted")
    return restore(score_quality(rows, trees, text, threshold).where("predicted = 1"))
