"""Quality classifier: interpolated modified Kneser-Ney trigrams of trusted text, and perplexity by count joins.

Training: every word of one half of the labelled good documents, by a hash; all of the other half sets the limits. A bounded
sample (`trusted`) is taken only where `max_docs` or `max_tokens` is given. The counts of the whole half are made and kept in
files (see `filed`). Those of a sample, of over `filed.MAX_ROWS` trigrams, or where tasks cannot open the shared folder, are
DataFrame aggregates and joins over 64-bit word hashes.

Scoring: each batch of documents meets the files bucket by bucket and nothing is shuffled. Tables made as DataFrames (trigrams,
bigrams, words) are met in joins on their hash: up to `max_broadcast` rows are packed as sorted arrays, cut into shards by the
top bits of the hash, and broadcast; larger ones are sharded by hash and joined by shuffle. The result is the same.

Verdict: mean negative log-likelihood a word, less two standard errors so that short texts are not condemned by chance,
against a quantile by language of the trusted half. Languages with under `least` trusted documents, and null, take the
quantile of all trusted documents together.

Defined results: a text without words has no perplexity and is rejected; a null doc_id stays null; repeated rows give
a result row each; with no trusted document at all nothing but empty texts is rejected; trusted documents of which none
can train raise an error.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from prefroute.session import materialise, reachable

from . import filed
from .common import beside_texts, extended, map_arrow, text_of, whole_rows, word_list
from .filed import chained

MAX_DOCS, MAX_TOKENS, MAX_BROADCAST = 4000, 800_000, 3_000_000
QUANTILE, LEAST, LEAST_SPREAD = 0.995, 40, 3.5
START = 0  # the id of what stands before a text
SHARD_BITS = 6


def keyed_hashes():
    """Word hashes after two start marks."""
    start = F.array(F.lit(START).cast("bigint"), F.lit(START).cast("bigint"))
    return F.concat(start, F.transform(word_list(text_of()), lambda w: F.xxhash64(w)))


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, lang, mark (hash of the text), h: word hashes after two start marks."""
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "lang", F.xxhash64(text_of()).alias("mark"), keyed_hashes().alias("h"))


def trigrams(rows: DataFrame, *keep: str) -> DataFrame:
    """One row per word with the two before it; a text without words gives one row of nulls."""
    n = F.size("h") - 2
    zipped = F.arrays_zip(F.slice("h", F.lit(1), n).alias("u"), F.slice("h", F.lit(2), n).alias("v"), F.slice("h", F.lit(3), n).alias("w"))
    return rows.select(*keep, F.inline_outer(zipped).alias("u", "v", "w"))


def _discounts(counts: DataFrame, column: str) -> tuple[float, float, float]:
    """Modified Kneser-Ney discounts from the counts of counts one to four."""
    return filed.discounts([float(x or 0) for x in counts.agg(*[F.sum((F.col(column) == k).cast("long")) for k in (1, 2, 3, 4)]).first()])


def _smoothed(counts: DataFrame, column: str, context: list[str]) -> tuple[DataFrame, DataFrame]:
    """Per n-gram its discounted share, and per context the weight left for the order below."""
    d1, d2, d3 = _discounts(counts, column)
    c = F.col(column)
    cut = F.when(c == 1, d1).when(c == 2, d2).otherwise(d3)
    total = counts.groupBy(*context).agg(F.sum(c).alias("total"), F.sum(cut).alias("left")) if context else counts.agg(F.sum(c).alias("total"), F.sum(cut).alias("left"))
    weight = total.withColumn("back", F.col("left") / F.col("total"))
    share = (counts.join(weight, context) if context else counts.join(F.broadcast(weight), F.lit(True))).withColumn("share", (c - cut) / F.col("total"))
    return share, weight


class Model:
    """tri (k, lp), bi (k, lp, bow), uni (k, lp, bow) by hash, and the log-probability of an unknown word."""

    def __init__(self, tri: DataFrame, bi: DataFrame, uni: DataFrame, unknown: float, rows: int):
        self.tri, self.bi, self.uni, self.unknown, self.rows = tri, bi, uni, unknown, rows


def fit(tokens: DataFrame) -> Model | None:
    """tokens: (u, v, w) of the training text."""
    c3 = materialise(tokens.groupBy("u", "v", "w").agg(F.count(F.lit(1)).alias("c")))
    rows = c3.count()
    if not rows:
        return None
    c2 = materialise(c3.groupBy("v", "w").agg(F.count(F.lit(1)).alias("c")))
    c1 = c2.groupBy("w").agg(F.count(F.lit(1)).alias("c"))
    s3, w3 = _smoothed(c3, "c", ["u", "v"])
    s2, w2 = _smoothed(c2, "c", ["v"])
    s1, w1 = _smoothed(c1, "c", [])
    back, words = w1.select("back").first()[0], c1.count()
    unknown = back / (words + 1)
    uni = materialise(s1.select("w", (F.col("share") + unknown).alias("p")))
    bi = materialise(s2.select("v", "w", "share", "back").join(uni.withColumnRenamed("p", "p1"), "w").select("v", "w", (F.col("share") + F.col("back") * F.col("p1")).alias("p")))
    tri = s3.select("u", "v", "w", "share", "back").join(bi.withColumnRenamed("p", "p2"), ["v", "w"]).select(F.xxhash64("u", "v", "w").alias("k"), F.log(F.col("share") + F.col("back") * F.col("p2")).cast("float").alias("lp"))
    bows2 = w3.select(F.xxhash64("u", "v").alias("k"), F.log("back").cast("float").alias("bow"))
    bi_table = bi.select(F.xxhash64("v", "w").alias("k"), F.log("p").cast("float").alias("lp")).join(bows2, "k", "full")
    uni_table = uni.select(F.col("w").alias("k"), F.log("p").cast("float").alias("lp")).join(w2.select(F.col("v").alias("k"), F.log("back").cast("float").alias("bow")), "k", "full")
    return Model(materialise(tri), materialise(bi_table), materialise(uni_table), math.log(unknown), rows)


class Shards:
    """A count table as sorted hashes and float columns, with the bounds of its shards by the top bits of the hash."""

    def __init__(self, table: pa.Table):
        k = table.column("k").to_numpy().view(np.uint64)
        by = np.argsort(k)
        self.k = k[by]
        self.columns = [table.column(c).to_numpy(zero_copy_only=False).astype(np.float32)[by] for c in table.column_names if c != "k"]
        tops = np.arange(1 << SHARD_BITS, dtype=np.uint64) << np.uint64(64 - SHARD_BITS)
        self.bounds = np.append(np.searchsorted(self.k, tops), len(k))

    def look_up(self, keys: np.ndarray) -> list[np.ndarray]:
        """The columns at each key, not a number where it is missing: a join shard by shard."""
        by = np.argsort(keys >> np.uint64(64 - SHARD_BITS), kind="stable")
        asked = keys[by]
        ends = np.searchsorted(asked >> np.uint64(64 - SHARD_BITS), np.arange(1, (1 << SHARD_BITS) + 1, dtype=np.uint64))
        at = np.zeros(len(keys), dtype=np.int64)
        begin = 0
        for shard, end in enumerate(ends.tolist()):
            low, high = self.bounds[shard], self.bounds[shard + 1]
            at[begin:end] = low + np.searchsorted(self.k[low:high], asked[begin:end])
            begin = end
        at = np.minimum(at, max(0, len(self.k) - 1))
        found = (self.k[at] == asked) if len(self.k) else np.zeros(len(keys), bool)
        out = []
        for column in self.columns:
            value = np.full(len(keys), np.nan, dtype=np.float64)
            value[by[found]] = column[at[found]]
            out.append(value)
        return out


class Packed:
    """The model as arrays, for tasks."""

    def __init__(self, model: Model):
        self.tri, self.bi, self.uni = (Shards(t.toArrow()) for t in (model.tri, model.bi, model.uni))
        self.unknown = model.unknown

    def score(self, lists: pa.Array, words: int = 300_000) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Words, mean negative log-likelihood and spread of each list of word hashes after two start marks, some texts at a time."""
        ends = lists.offsets.to_numpy()
        cuts = np.unique(np.searchsorted(ends, np.arange(ends[0], ends[-1] + words, words)).clip(0, len(lists)))
        parts = [self._score(lists.slice(a, b - a)) for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]
        return tuple(np.concatenate(x) for x in zip(*parts, strict=True))

    def _score(self, lists: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        ends = lists.offsets.to_numpy().astype(np.int64)
        h = lists.values.to_numpy()[ends[0] : ends[-1]].view(np.uint64)
        ends -= ends[0]
        starts, n = ends[:-1], np.diff(ends) - 2
        first = np.zeros(len(h), dtype=bool)
        first[starts] = True
        real = ~first
        real[starts + 1] = False  # places of words; the two marks before them are only context
        one, two = chained(h, 42), None
        two = chained(h[1:], one[:-1])  # at place i of `two`: the words i and i + 1
        lp1, bow1 = self.uni.look_up(h)
        lp2, bow2 = self.bi.look_up(two)
        w = np.flatnonzero(real)
        (lp3,) = self.tri.look_up(chained(h[w], two[w - 2]))
        low = np.where(np.isnan(lp1[w]), self.unknown, lp1[w]) + np.nan_to_num(bow1[w - 1])
        low = np.where(np.isnan(lp2[w - 1]), low, lp2[w - 1])
        lp = np.where(np.isnan(lp3), np.nan_to_num(bow2[w - 2]) + low, lp3)
        bounds = np.concatenate(([0], np.cumsum(n)))
        sums, squares = (np.add.reduceat(np.append(x, 0.0), np.minimum(bounds[:-1], len(x))) for x in (lp, lp * lp))
        with np.errstate(invalid="ignore", divide="ignore"):
            mean = np.where(n > 0, -sums / n, np.nan)
            spread = np.sqrt(np.maximum(0.0, squares / n - mean * mean))
        return n, mean, np.where(n > 0, spread, np.nan)


def moved(model: Model | filed.Filed, max_broadcast: int = MAX_BROADCAST) -> bool:
    """Whether texts meet the tables by shuffle."""
    return not isinstance(model, filed.Filed) and model.rows > max_broadcast


def shipped(rows: DataFrame, model: Model | filed.Filed):
    """What scores lists of word hashes in tasks."""
    return rows.sparkSession.sparkContext.broadcast(model if isinstance(model, filed.Filed) else Packed(model))


def scored(rows: DataFrame, model: Model | filed.Filed, max_broadcast: int = MAX_BROADCAST) -> DataFrame:
    """doc_id, lang, mark, copies, n_words, nll (mean a word), spread (standard deviation): one row per row, or, from
    tables too large to broadcast, one per distinct row, which stands for `copies` of them."""
    if moved(model, max_broadcast):
        return joined(rows, model)
    shared = shipped(rows, model)
    plain = rows.select("doc_id", "lang", "mark", "h")
    schema = extended(plain.drop("h").schema, "copies", "bigint")
    for name, kind in (("n_words", "bigint"), ("nll", "double"), ("spread", "double")):
        schema = extended(schema, name, kind)

    def step(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            n, mean, spread = shared.value.score(batch.column(3))
            empty = n == 0
            yield {"doc_id": batch.column(0), "lang": batch.column(1), "mark": batch.column(2), "copies": np.ones(len(n), np.int64), "n_words": n, "nll": pa.array(mean, mask=empty), "spread": pa.array(spread, mask=empty)}

    return map_arrow(plain, schema, step)


def joined(rows: DataFrame, model: Model) -> DataFrame:
    """As scored(), by joins of shuffled rows: a row per word."""
    t = trigrams(rows.select("doc_id", "lang", "mark", "h"), "doc_id", "lang", "mark")
    t = t.select("doc_id", "lang", "mark", "v", "w", F.when(F.col("w").isNotNull(), F.xxhash64("u", "v", "w")).alias("k3"), F.xxhash64("u", "v").alias("kc"), F.xxhash64("v", "w").alias("k2"))
    tri, bi, uni = model.tri, model.bi, model.uni
    looked_up = (
        t.join(tri.alias("g3"), F.col("k3") == F.col("g3.k"), "left")
        .join(bi.alias("g2"), F.col("k2") == F.col("g2.k"), "left")
        .join(bi.alias("c2"), F.col("kc") == F.col("c2.k"), "left")
        .join(uni.alias("g1"), F.col("w") == F.col("g1.k"), "left")
        .join(uni.alias("c1"), F.col("v") == F.col("c1.k"), "left")
        .select("doc_id", "lang", "mark", "v", "w", "kc", F.col("g3.lp").alias("lp3"), F.col("g2.lp").alias("lp2"), F.col("c2.bow").alias("bow2"), F.col("g1.lp").alias("lp1"), F.col("c1.bow").alias("bow1"))
    )
    zero = F.lit(0.0)
    lower = F.coalesce(F.col("lp2").cast("double"), F.coalesce("bow1", zero) + F.coalesce("lp1", F.lit(model.unknown)))
    lp = F.when(F.col("w").isNotNull(), F.coalesce(F.col("lp3").cast("double"), F.coalesce("bow2", zero) + lower))
    first = (F.col("w").isNull() | ((F.col("kc") == F.xxhash64(F.lit(START).cast("bigint"), F.lit(START).cast("bigint"))) & (F.col("v") == START))).cast("long")
    sums = looked_up.select("doc_id", "lang", "mark", lp.alias("lp"), first.alias("first")).groupBy("doc_id", "lang", "mark").agg(F.sum("first").alias("copies"), F.count("lp").alias("n"), F.sum("lp").alias("s"), F.sum(F.col("lp") * F.col("lp")).alias("q"))
    mean = -F.col("s") / F.col("n")
    return sums.select("doc_id", "lang", "mark", "copies", (F.col("n") / F.col("copies")).cast("bigint").alias("n_words"), mean.alias("nll"), F.sqrt(F.greatest(F.lit(0.0), F.col("q") / F.col("n") - mean * mean)).alias("spread"))


def good_ids(labels: DataFrame) -> DataFrame:
    return labels.where("quality = 1 and coalesce(toxic, 0) = 0 and doc_id is not null").select("doc_id").distinct()


def trusted(docs: DataFrame, labels: DataFrame, max_docs: int = MAX_DOCS, max_tokens: int = MAX_TOKENS) -> tuple[DataFrame, DataFrame]:
    """A sample of the training half as rows (doc_id, lang, mark, h), and the doc_ids of the half that sets the limits."""
    good = good_ids(labels).withColumn("r", F.xxhash64("doc_id"))
    chosen = good.where("pmod(r, 2) = 0").orderBy("r", "doc_id").limit(max_docs)
    held = good.where("pmod(r, 2) = 1").select("doc_id")
    rows = materialise(keyed(docs.join(F.broadcast(chosen.select("doc_id")), "doc_id", "left_semi")).withColumn("r", F.xxhash64("doc_id")))
    each = F.least(F.col("n"), F.lit(max(1, max_tokens // 100)))  # a long text fills no more of the sample
    before = F.coalesce(F.sum(F.col("copies") * each).over(W.orderBy("r", "doc_id", "mark").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    sizes = rows.groupBy("r", "doc_id", "mark").agg(F.first(F.size("h") - 2).alias("n"), F.count(F.lit(1)).alias("copies")).withColumn("before", before).where(F.col("before") < max_tokens)
    taken = sizes.select("doc_id", "mark", F.least(each, F.ceil((max_tokens - F.col("before")) / F.col("copies"))).cast("int").alias("taken"))
    return rows.join(F.broadcast(taken), ["doc_id", "mark"]).withColumn("h", F.slice("h", F.lit(1), F.col("taken") + 2)).drop("taken"), held


def halves(docs: DataFrame, labels: DataFrame) -> tuple[DataFrame, DataFrame]:
    """As trusted, with every word of the training half."""
    good = good_ids(labels)
    first = F.pmod(F.xxhash64("doc_id"), F.lit(2)) == 0
    return keyed(docs.join(beside_texts(good.where(first)), "doc_id", "left_semi")), good.where(~first)


def adjusted():
    """The mean less two standard errors; the spread of a few words says little, so it has a floor."""
    return F.col("nll") - 2 * F.greatest(F.col("spread"), F.lit(LEAST_SPREAD)) / F.sqrt("n_words")


def limits(scores: DataFrame, quantile: float = QUANTILE, least: int = LEAST) -> tuple[dict[str, float], float]:
    """Limit by language, and for the rest: a quantile of what trusted documents score."""
    q = lambda df: df.agg(F.count("nll").alias("n"), F.percentile_approx(adjusted(), F.lit(quantile), F.lit(10_000)).alias("q"))
    known = scores.where("n_words > 0")
    everything = q(known).first()
    if not everything.n:
        return {}, math.inf
    return {r.lang: r.q for r in q(known.where("lang is not null").groupBy("lang")).collect() if r.n >= least}, everything.q


def counted(docs: DataFrame, labels: DataFrame, training: DataFrame) -> filed.Filed | None:
    """The model in files; None without words, and beyond the trigrams that files are read for."""
    first = F.pmod(F.xxhash64("doc_id"), F.lit(2)) == 0
    chars = docs.join(beside_texts(good_ids(labels).where(first)), "doc_id", "left_semi").agg(F.coalesce(F.sum(F.char_length("text")), F.lit(0))).first()[0]
    model = filed.fit(training, chars)
    return model if model is not None and model.rows <= filed.MAX_ROWS else None


def learned(docs: DataFrame, labels: DataFrame, **how) -> tuple[Model | filed.Filed | None, DataFrame]:
    """The model, and the doc_ids that set the limits. how: the bounds of a sample; without them all of the half counts."""
    training, held = trusted(docs, labels, **how) if how else halves(docs, labels)
    model = counted(docs, labels, training) if not how and reachable(docs.sparkSession) else None
    if model is None:
        model = fit(trigrams(training, "doc_id").where("w is not null").select("u", "v", "w"))
    if model is None and not keyed(docs).where(F.size("h") > 2).join(good_ids(labels), "doc_id", "left_semi").isEmpty():
        raise ValueError("trusted documents exist, but none of them can train: the training half or its sample is empty")
    return model, held


def cuts(by_lang: dict[str, float], rest: float):
    """The limit of a row."""
    cut = F.lit(rest)
    for lang, limit in sorted(by_lang.items()):
        cut = F.when(F.col("lang") == lang, F.lit(limit)).otherwise(cut)
    return cut


def verdicts(scores: DataFrame, held: DataFrame) -> DataFrame:
    """scores with adjusted, cut, kept."""
    cut = cuts(*limits(materialise(scores.select("doc_id", "lang", "n_words", "nll", "spread").join(held, "doc_id", "left_semi"))))
    return scores.select("doc_id", "lang", "mark", "copies", "n_words", "nll", adjusted().alias("adjusted"), cut.alias("cut"), F.coalesce(adjusted() <= cut, F.lit(False)).alias("kept"))


def judged(docs: DataFrame, labels: DataFrame, **how) -> DataFrame:
    """doc_id, lang, mark, copies, n_words, nll, adjusted, cut, kept: a row stands for `copies` equal rows of docs."""
    model, held = learned(docs, labels, **how)
    if model is None:
        nothing = F.lit(None).cast("double")
        return keyed(docs).select("doc_id", "lang", "mark", F.lit(1).cast("bigint").alias("copies"), (F.size("h") - 2).cast("bigint").alias("n_words"), nothing.alias("nll"), nothing.alias("adjusted"), nothing.alias("cut"), (F.size("h") > 2).alias("kept"))
    return verdicts(materialise(scored(keyed(docs), model)), held)  # a row per document; the limits come from the same scores


def keep_good(docs: DataFrame, labels: DataFrame, max_broadcast: int = MAX_BROADCAST, **how) -> DataFrame:
    """The rows of docs that the classifier keeps. With packed tables every text is scored once for the limits and once where
    it is kept or dropped, so that no text is moved; else the verdicts are joined to the rows."""
    model, held = learned(docs, labels, **how)
    if model is None:
        return docs.where(F.size(word_list(text_of())) > 0)
    scores = materialise(scored(keyed(docs), model, max_broadcast))
    if moved(model, max_broadcast):
        bad = verdicts(scores, held).where(~F.col("kept")).select(F.col("doc_id").alias("_id"), F.col("mark").alias("_bad"), F.col("lang").alias("_lang"))
        rows = whole_rows(docs, "doc_id", "lang", F.xxhash64(text_of()).alias("_mark"))
        return rows.join(bad, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_mark") == F.col("_bad")) & F.col("lang").eqNullSafe(F.col("_lang")), "left_anti").select("_row.*")
    cut = cuts(*limits(materialise(scores.join(held, "doc_id", "left_semi"))))
    shared = shipped(docs, model)
    rows = whole_rows(docs, cut.alias("cut"), keyed_hashes().alias("h"))

    def step(batches):
        for batch in batches:
            if batch.num_rows:
                n, mean, spread = shared.value.score(batch.column(1))
                with np.errstate(invalid="ignore", divide="ignore"):
                    kept = (n > 0) & (mean - 2 * np.maximum(spread, LEAST_SPREAD) / np.sqrt(n) <= batch.column(0).to_numpy())
                whole = batch.column(2).filter(pa.array(kept))
                yield pa.RecordBatch.from_arrays(whole.flatten(), schema=pa.schema(list(whole.type)))

    return map_arrow(rows, docs.schema, step)


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    each = judged(docs, labels).withColumn("_copy", F.explode(F.sequence(F.lit(1), F.greatest(F.lit(1), F.col("copies").cast("int")))))
    return each.select("doc_id", "lang", "n_words", F.round("nll", 6).alias("nll"), F.round(F.exp("nll"), 3).alias("perplexity"), F.round("cut", 6).alias("cut"), "kept")
