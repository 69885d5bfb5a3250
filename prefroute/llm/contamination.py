"""Benchmark decontamination: every passage of every document queries a BM25 inverted index of the test items.

Impacts are BM25 weights divided by the item's score against itself, so a passage that holds all words of an item
scores one, and one threshold serves all items. Search is block-max WAND: each posting list keeps its largest impact, and
its largest by block of items. Of a query's terms, those with long lists whose largest impacts together stay under the
threshold can't bring up an item alone, so their lists aren't read; the block maxima of the others leave a few blocks, or
none; only there the pivot loop runs over the postings. A group of neighbouring passages is tried first, then each passage.
Work goes with the entries that match a passage's rarer words, not with the size of the index. What is retrieved is verified:
five-word shingles of the item, and the words of its question part and of its answer part (the last third of its words)
in the passage.

Document frequencies and lengths are those of the whole benchmark. The index is built on the driver in parts of at most
`part_items` items and shipped to the tasks, which read the documents once and hold one part at a time, so memory is
bounded whatever the size of the benchmark.

Defined results: null text has no passages; null or empty items match nothing; a repeated item is one item (smallest
item_id); a null item_id is left out; a null doc_id stays null; repeated documents give rows of their own.
"""

from __future__ import annotations

import bisect
import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefroute.session import materialise

from .common import map_arrow, struct

K1, B = 1.2, 0.75
THRESHOLD = 0.7
OVERLAP, SHINGLES, SHINGLE = 0.8, 0.5, 5
GROUP = 8
PART_ITEMS = 20_000


def statistics(texts: Iterator[str]) -> tuple[Counter, int, float]:
    """Document frequencies, number and mean length of the items of a benchmark."""
    df, n, total = Counter(), 0, 0
    for text in texts:
        words = text.encode().lower().split()
        if words:
            df.update(set(words))
            n, total = n + 1, total + len(words)
    return df, n, total / max(1, n)


def _slices(starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """The places start..end of all slices, one after the other."""
    sizes = ends - starts
    return np.repeat(starts - np.cumsum(sizes) + sizes, sizes) + np.arange(sizes.sum())


class Index:
    """Inverted index with block maxima over items [(item_id, text)]; known: statistics of the whole benchmark."""

    def __init__(self, items: list[tuple[int, str]], block: int = 4, known: tuple[Counter, int, float] | None = None, longest: int = 0):
        self.block = block
        df, n, mean = known or statistics(t for _, t in items)
        texts = [(i, t.encode().lower().split()) for i, t in items]
        self.ids = [i for i, w in texts if w]
        self.words = [w for _, w in texts if w]
        self.vocabulary: dict[bytes, int] = {}
        term, item, impact = [], [], []
        for k, words in enumerate(self.words):
            c = Counter(words)
            weight = {t: math.log1p((n - df[t] + 0.5) / (df[t] + 0.5)) * tf * (K1 + 1) / (tf + K1 * (1 - B + B * len(words) / mean)) for t, tf in c.items()}
            whole = sum(weight.values())
            for t, w in weight.items():
                term.append(self.vocabulary.setdefault(t, len(self.vocabulary)))
                item.append(k)
                impact.append(w / whole)
        term, item, impact = np.array(term, np.int64), np.array(item, np.int64), np.array(impact, np.float64)
        by = np.argsort(term, kind="stable")  # postings by term, then item
        self.item, self.impact = item[by], impact[by]
        self.starts = np.searchsorted(term[by], np.arange(len(self.vocabulary) + 1))
        self.blocks = len(self.words) // block + 1
        key = term[by] * self.blocks + self.item // block
        first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1]))) if len(key) else np.zeros(0, np.int64)
        self.block_key = key[first]  # term and block, in order
        self.block_upper = np.maximum.reduceat(self.impact, first) if len(first) else np.zeros(0)
        self.block_starts = np.searchsorted(self.block_key, np.arange(len(self.vocabulary) + 1) * self.blocks)
        self.upper = np.maximum.reduceat(self.impact, self.starts[:-1]) if len(self.impact) else np.zeros(0)
        self.touched = 0  # entries of posting lists and block lists that searches have read
        self.step = max(64, longest, max(map(len, self.words), default=1))
        self.length = 2 * self.step  # an item anywhere lies whole in some passage

    def reachable(self, terms: np.ndarray, least: float) -> np.ndarray:
        """Blocks in which some item may score `least` with these (distinct) terms."""
        slack, upper = least - 1e-9, self.upper[terms]
        sizes = self.block_starts[terms + 1] - self.block_starts[terms]
        order = np.argsort(-sizes / upper, kind="stable")
        idle = int(np.searchsorted(np.cumsum(upper[order]), slack))  # the longest lists for their impact: together under the threshold
        if idle == len(terms):
            return np.zeros(0, np.int64)
        active, passive = terms[order[idle:]], terms[order[:idle]]
        at = _slices(self.block_starts[active], self.block_starts[active + 1])
        self.touched += len(at)
        bound = np.bincount(self.block_key[at] % self.blocks, self.block_upper[at], self.blocks)
        alive = np.flatnonzero(bound >= slack - upper[order[:idle]].sum())
        if not len(alive) or not idle:
            return alive
        wanted = passive[:, None] * self.blocks + alive[None, :]
        at = np.minimum(np.searchsorted(self.block_key, wanted), len(self.block_key) - 1)
        self.touched += at.size
        return alive[bound[alive] + np.where(self.block_key[at] == wanted, self.block_upper[at], 0.0).sum(axis=0) >= slack]

    def search(self, terms: set[int], least: float) -> Iterator[tuple[int, float]]:
        """Block-max WAND: all (item, score) with a score of at least `least`."""
        if not terms:
            return
        known, slack = np.fromiter(sorted(terms), np.int64, len(terms)), least - 1e-9
        for block in self.reachable(known, least).tolist():
            low, high = block * self.block, (block + 1) * self.block
            lists = []  # what each list has in this block: its largest impact there, items, impacts
            at = np.minimum(np.searchsorted(self.block_key, known * self.blocks + block), len(self.block_key) - 1)
            self.touched += len(at)
            for t, k in zip(known[self.block_key[at] == known * self.blocks + block].tolist(), at[self.block_key[at] == known * self.blocks + block].tolist(), strict=True):
                a, b = self.starts[t] + np.searchsorted(self.item[self.starts[t] : self.starts[t + 1]], (low, high))
                lists.append((float(self.block_upper[k]), self.item[a:b].tolist(), self.impact[a:b].tolist()))
                self.touched += int(b - a)
            yield from self._pivots(lists, slack)

    @staticmethod
    def _pivots(lists: list[tuple[float, list[int], list[float]]], slack: float) -> Iterator[tuple[int, float]]:
        """The pivot loop over lists (upper, items, impacts)."""
        cursors = sorted([items[0], k, 0] for k, (_, items, _) in enumerate(lists))
        while cursors:
            total, pivot = 0.0, None
            for n, (_, k, _) in enumerate(cursors):
                total += lists[k][0]
                if total >= slack:
                    pivot = n
                    break
            if pivot is None:
                return
            goal = cursors[pivot][0]
            while pivot + 1 < len(cursors) and cursors[pivot + 1][0] == goal:
                pivot += 1
            if cursors[0][0] == goal:
                score = math.fsum(lists[k][2][at] for _, k, at in cursors[: pivot + 1])
                if score >= slack:
                    yield goal, score
                goal += 1
            ahead = []
            for _, k, at in cursors[: pivot + 1]:
                at = bisect.bisect_left(lists[k][1], goal, at)
                if at < len(lists[k][1]):
                    ahead.append([lists[k][1][at], k, at])
            cursors = sorted(ahead + cursors[pivot + 1 :])

    def verify(self, item: int, passage: list[bytes]) -> tuple[float, float, float]:
        """Shares of the item's shingles, question words and answer words that the passage holds."""
        words = self.words[item]
        width = min(SHINGLE, len(words))
        own = [tuple(words[i : i + width]) for i in range(len(words) - width + 1)]
        there = {tuple(passage[i : i + width]) for i in range(len(passage) - width + 1)}
        split = max(1, math.ceil(len(words) * 2 / 3))
        have = Counter(passage)
        share = lambda part: sum((Counter(part) & have).values()) / len(part) if part else 1.0
        return sum(s in there for s in own) / len(own), share(words[:split]), share(words[split:])

    def leaks(self, raw: bytes, least: float = THRESHOLD) -> list[tuple[int, int, float, float, float, float]]:
        """(item, first word of the passage, score, shingles, question, answer): the best verified passage of each item."""
        words = raw.lower().split()
        if not words or not self.ids:
            return []
        get = self.vocabulary.get
        terms = np.fromiter((get(w, -1) for w in words), np.int64, len(words))
        best: dict[int, tuple] = {}
        span = self.step * GROUP
        distinct = lambda part: np.unique(part[part >= 0])
        for base in range(0, max(1, len(words) - self.step), span):
            part = distinct(terms[base : base + span + self.step])
            if not len(part) or not len(self.reachable(part, least)):
                continue
            for start in range(base, min(base + span, max(1, len(words) - self.step)), self.step):
                passage = words[start : start + self.length]
                for item, score in self.search(set(distinct(terms[start : start + self.length]).tolist()), least):
                    shingles, question, answer = self.verify(item, passage)
                    if shingles >= SHINGLES and question >= OVERLAP and answer >= OVERLAP and (item not in best or best[item][2] < score):
                        best[item] = (item, start, score, shingles, question, answer)
        return [best[k] for k in sorted(best)]


def indexes(benchmark: DataFrame, part_items: int = PART_ITEMS, part_bytes: int = 64_000_000) -> Iterator[Index]:
    """Indexes over parts of the items; the driver holds the vocabulary and one part at a time."""
    items = materialise(benchmark.where("item_id is not null and length(text) > 0").groupBy("text").agg(F.min("item_id").alias("item_id"))).orderBy("item_id", "text")
    known = statistics(row.text for row in items.toLocalIterator())
    longest = max((len(row.text.split()) for row in items.toLocalIterator()), default=0)
    held, size = [], 0
    for row in items.toLocalIterator():
        held.append((row.item_id, row.text))
        size += len(row.text)
        if len(held) >= part_items or size >= part_bytes:
            yield Index(held, known=known, longest=longest)
            held, size = [], 0
    if held:
        yield Index(held, known=known, longest=longest)


def shipped(spark, parts: Iterator[Index]) -> list:
    return [spark.sparkContext.broadcast(index) for index in parts]


def in_turn(batches: Iterator[pa.RecordBatch], parts: list, chunk_bytes: int = 64_000_000) -> Iterator[list[pa.RecordBatch]]:
    """With one part: each batch alone. With more: runs of batches, so that a part is loaded once for many."""
    held, size = [], 0
    for batch in batches:
        held.append(batch)
        size += batch.nbytes
        if len(parts) == 1 or size >= chunk_bytes:
            yield held
            held, size = [], 0
    if held:
        yield held


def _found(held: list[pa.RecordBatch], column: int, parts: list, least: float) -> list[list[list[tuple]]]:
    """Per batch and row, the leaks of all parts as (item_id, ...)."""
    raws = [batch.column(column).cast(pa.binary()).to_pylist() for batch in held]
    out = [[[] for _ in rows] for rows in raws]
    for part in parts:
        index = part.value
        for rows, found in zip(raws, out, strict=True):
            for raw, mine in zip(rows, found, strict=True):
                if raw:
                    mine += [(index.ids[x[0]], *x[1:]) for x in index.leaks(raw, least)]
        if len(parts) > 1:
            part.__dict__.pop("_value", None)  # the task holds one part at a time
    return out


def leaked(docs: DataFrame, benchmark: DataFrame, least: float = THRESHOLD, part_items: int = PART_ITEMS) -> DataFrame:
    """doc_id, item_id, start (first word of the passage), score, shingles, question, answer."""
    schema = struct(doc_id="bigint", item_id="bigint", start="bigint", score="double", shingles="double", question="double", answer="double")
    parts = shipped(docs.sparkSession, indexes(benchmark, part_items))

    def step(batches):
        for held in in_turn(batches, parts):
            for batch, found in zip(held, _found(held, 1, parts, least), strict=True):
                rows = [(doc, *x) for doc, mine in zip(batch.column(0).to_pylist(), found, strict=True) for x in mine]
                yield {f.name: [r[k] for r in rows] for k, f in enumerate(schema)}

    return map_arrow(docs.select(F.col("doc_id").cast("bigint"), "text").where("length(text) > 0"), schema, step)


def clean(docs: DataFrame, benchmark: DataFrame, least: float = THRESHOLD, part_items: int = PART_ITEMS) -> DataFrame:
    """The rows of docs without a verified leak."""
    parts, at = shipped(docs.sparkSession, indexes(benchmark, part_items)), docs.columns.index("text")

    def step(batches):
        for held in in_turn(batches, parts):
            for batch, found in zip(held, _found(held, at, parts, least), strict=True):
                yield batch.filter(pa.array([not mine for mine in found], pa.bool_()))

    return map_arrow(docs, docs.schema, step)


def digest(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    return leaked(docs, benchmark)
