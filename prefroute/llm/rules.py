"""Quality rules: gradient-boosted trees over document statistics.

Statistics are counted once per whole text. The trees are fitted in numpy from histograms, with monotonic
constraints on chosen features, and flattened into node arrays that score a batch without a loop over rows.
Fitting takes half of at most `max_rows` labelled rows, in order of a hash (a documented bound); all labelled good
rows outside the fit set the threshold.

Defined results: null text has no words and fails the base rules; null doc_id stays null; repeated rows give one
result row each; labels with nulls are left out; with fewer than 20 labels of either class the trees say good.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefroute.session import materialise

from .common import BLANKS, map_arrow, struct

# fixed values: the symbols that count
SYMBOLS = "#*$%&|<>"
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
FEATURES = ("log_words", "word_length", "symbols", "dup_lines", "repeats", "upper", "digits", "marks", "variety", "line_words", "punctuation")
#: 1: more is never better; -1: more is never worse; 0: free
MONOTONE = (0, 0, 1, 1, 1, 1, 0, 1, 0, 0, 0)
_UPPER, _DIGIT, _MARK, _POINT = b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b"!?", b".,;:"


def repeat_words(words: list[bytes], width: int = 5) -> int:
    """Words inside windows that occur at least twice in the text, the first occurrence included."""
    if len(words) <= width:
        return 0
    windows = list(zip(*(words[i:] for i in range(width)), strict=False))
    if len(set(windows)) == len(windows):
        return 0
    count, covered, end = Counter(windows), 0, 0
    for i, w in enumerate(windows):
        if count[w] > 1:
            covered += i + width - max(i, end)
            end = i + width
    return covered


def dup_lines(text: str) -> int:
    seen, n = set(), 0
    for line in text.split("\n"):
        if line.strip(BLANKS):
            if line in seen:
                n += 1
            seen.add(line)
    return n


def statistics(text: str) -> tuple[list[int], list[float]]:
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()
    n, size = len(words), len(raw)
    chars = len(text) - sum(map(text.count, BLANKS))
    symbols, dups, repeats = sum(map(text.count, SYMBOLS)), dup_lines(text), repeat_words(words)
    lines = text.count("\n") + 1
    share = lambda deleted: (size - len(raw.translate(None, deleted))) / max(1, chars)
    return [n, chars, symbols, dups, repeats], [
        float(np.log1p(n)), chars / max(1, n), symbols / max(1, chars), dups / lines, repeats / max(1, n), share(_UPPER), share(_DIGIT), share(_MARK),
        len(set(words)) / max(1, n) ** 0.8, min(400.0, n / lines), share(_POINT),
    ]


def measured(docs: DataFrame) -> DataFrame:
    """doc_id, the five counts, and the features as an array."""
    schema = struct(doc_id="bigint", **dict.fromkeys(COUNTS, "bigint"), features="array<double>")

    def step(batches):
        for batch in batches:
            got = [statistics(t or "") for t in batch.column(1).to_pylist()]
            yield {"doc_id": batch.column(0)} | {c: [g[0][i] for g in got] for i, c in enumerate(COUNTS)} | {"features": [g[1] for g in got]}

    return map_arrow(docs.select(F.col("doc_id").cast("bigint"), "text"), schema, step)


@dataclass
class Trees:
    """Complete binary trees in node arrays: node i has children 2i+1 and 2i+2; the last level holds the leaves."""

    depth: int
    feature: np.ndarray
    cut: np.ndarray
    leaf: np.ndarray
    start: float
    threshold: float = 0.0

    def raw(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.start)
        rows = np.arange(len(x))
        inner = 2**self.depth - 1
        for feature, cut, leaf in zip(self.feature, self.cut, self.leaf, strict=True):
            node = np.zeros(len(x), dtype=np.int64)
            for _ in range(self.depth):
                node = 2 * node + 1 + (x[rows, feature[node]] > cut[node])
            out += leaf[node - inner]
        return out


def fit_trees(x: np.ndarray, y: np.ndarray, monotone=MONOTONE, trees: int = 40, depth: int = 3, rate: float = 0.2, bins: int = 48, l2: float = 2.0, least: float = 3.0) -> Trees:
    """Logistic boosting on histograms. A split against its feature's direction is refused, and the midpoint of an accepted one bounds both sides."""
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(x.shape[1])]
    binned = np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(edges)], axis=1)
    mean = min(max(float(y.mean()), 1e-6), 1 - 1e-6)
    start = float(np.log(mean / (1 - mean)))
    score, inner = np.full(len(y), start), 2**depth - 1
    features, cuts, leaves = [], [], []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-score))
        g, h = p - y, np.maximum(p * (1 - p), 1e-9)
        feature, cut, value = np.zeros(inner, np.int64), np.full(inner, np.inf), np.zeros(2 * inner + 1)
        at, low, high = np.zeros(len(y), np.int64), {0: -np.inf}, {0: np.inf}
        value[0] = -g.sum() / (h.sum() + l2)
        for node in range(inner):
            mine = np.flatnonzero(at == node)
            best, mid = (1e-6, None), value[node]
            for j, e in enumerate(edges) if len(mine) else ():
                gs, hs = (np.cumsum(np.bincount(binned[mine, j], v[mine], len(e) + 1))[:-1] for v in (g, h))
                gt, ht = g[mine].sum(), h[mine].sum()
                left, right = (np.clip(-a / (b + l2), low[node], high[node]) for a, b in ((gs, hs), (gt - gs, ht - hs)))
                gain = -(gs * left + 0.5 * (hs + l2) * left**2) - ((gt - gs) * right + 0.5 * (ht - hs + l2) * right**2) + (gt * value[node] + 0.5 * (ht + l2) * value[node] ** 2)
                gain = np.where((np.minimum(hs, ht - hs) < least * 0.05) | (monotone[j] * (right - left) < 0), -1, gain)
                if len(gain) and gain.max() > best[0]:
                    k = int(gain.argmax())
                    best = (float(gain[k]), (j, e[k], left[k], right[k]))
            lo, hi = (low[node], high[node]), (low[node], high[node])
            value[2 * node + 1] = value[2 * node + 2] = value[node]
            if best[1]:
                j, feature[node], cut[node] = best[1][0], best[1][0], best[1][1]
                value[2 * node + 1], value[2 * node + 2] = best[1][2:]
                mid = sum(best[1][2:]) / 2
                if monotone[j] > 0:
                    lo, hi = (low[node], mid), (mid, high[node])
                elif monotone[j] < 0:
                    lo, hi = (mid, high[node]), (low[node], mid)
            (low[2 * node + 1], high[2 * node + 1]), (low[2 * node + 2], high[2 * node + 2]) = lo, hi
            at[mine] = 2 * node + 1 + (x[mine, feature[node]] > cut[node])
        features.append(feature)
        cuts.append(cut)
        leaves.append(value[inner:] * rate)
        score += leaves[-1][at - inner]
    return Trees(depth, np.array(features), np.array(cuts), np.array(leaves), start)


def train(docs: DataFrame, labels: DataFrame, max_rows: int = 20_000, spare: float = 0.002) -> tuple[Trees | None, DataFrame]:
    """Trees that score how bad a document is, and the judged rows of docs. The threshold spares all but `spare` of the good rows outside the fit, and never lies under even odds."""
    every = labels.where("doc_id is not null and quality in (0, 1)").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    marked = every.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    rows = measured(docs.where("doc_id is not null").join(F.broadcast(marked.select("doc_id")), "doc_id", "left_semi")).join(F.broadcast(marked), "doc_id").select("doc_id", "quality", "features").dropDuplicates(["doc_id"]).collect()
    if min(sum(r.quality == q for r in rows) for q in (0, 1)) < 20:
        return None, judged(docs, None)
    rows.sort(key=lambda r: r.doc_id)
    x, y = np.array([r.features for r in rows]), np.array([1.0 - r.quality for r in rows])
    held = np.arange(len(y)) % 2 == 1
    model = fit_trees(x[~held], y[~held])
    fitted = docs.sparkSession.createDataFrame([(r.doc_id,) for r in rows[::2]], "doc_id bigint")
    good = every.where("quality = 1").select("doc_id").join(F.broadcast(fitted), "doc_id", "left_anti")
    scores = materialise(judged(docs, model))  # a row per document; the threshold comes from the same scores
    high = scores.select("doc_id", "badness").join(good, "doc_id", "left_semi").agg(F.percentile_approx("badness", 1 - spare, 100_000)).first()[0]
    model.threshold = max(0.0, (high or 0.0) + 1e-9)
    return model, scores.withColumn("kept", ~F.col("base_failed") & (F.col("badness") <= model.threshold))


def judged(docs: DataFrame, model: Trees | None) -> DataFrame:
    """doc_id, the counts, base_failed, badness (log odds), kept."""
    schema = struct(doc_id="bigint", **dict.fromkeys(COUNTS, "bigint"), base_failed="boolean", badness="double", kept="boolean")

    def step(batches):
        for batch in batches:
            got = [statistics(t or "") for t in batch.column(1).to_pylist()]
            c = np.array([g[0] for g in got], dtype=np.int64).reshape(-1, len(COUNTS))
            x = np.array([g[1] for g in got]).reshape(-1, len(FEATURES))
            bad = model.raw(x) if model else np.full(len(got), -1.0)
            failed = (c[:, 0] < 10) | (100 * c[:, 4] > 20 * c[:, 0])
            kept = ~failed & (bad <= (model.threshold if model else 0.0))
            yield {"doc_id": batch.column(0)} | {k: pa.array(c[:, i]) for i, k in enumerate(COUNTS)} | {"base_failed": pa.array(failed), "badness": pa.array(bad), "kept": pa.array(kept)}

    return map_arrow(docs.select(F.col("doc_id").cast("bigint"), "text"), schema, step)


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return train(docs, labels)[1]
