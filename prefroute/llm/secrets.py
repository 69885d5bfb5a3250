"""Secret scan with DataFrame functions only.

Base kinds are the patterns of assignments, access keys and hexadecimal strings. The method adds tokens that look
random: two first-order character Markov models, one of random strings and one of ordinary identifiers, give a
log-likelihood ratio, and a token counts as `random` where the ratio is high in all and per character.

Training samples are all documents with a quality label (at most `max_docs` of them in order of a hash, where it is given):
random strings are the values that the base patterns find in them, ordinary identifiers the other words of the good
ones. The random model is half the counts and half even over the characters of a token, so that alphabets the sample
lacks are not ruled out; the ordinary model falls back on its single characters, and a tenth of it is even, so that a
character it has not seen decides little. Only 128 x 128 counts come to the driver.

Defined results: null text is empty; null doc_id stays null; repeated rows give one result row each; labels with
null columns are left out; with no labelled good document no token counts as random, and with
no labelled random string that model is even.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import GAP, beside_texts, text_of, whole_rows

# fixed values: the base patterns
ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{12,}"
HEX = r"[0-9a-f]{32,}"
BASE_KINDS = ("assign", "access", "hex")
CANDIDATE = r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{16,}={0,2}"
TOKEN_CHARS = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
SPAN = "array<struct<start:bigint,rank:int,kind:string,end:bigint,value:string>>"
LEAST_TOTAL, LEAST_PER_STEP, LETTERS_PER_STEP = 8.0, 0.35, 1.25  # words run together have letters only, so those need more
RUN = 256


def _runs(items: Column) -> Column:
    """The elements of an array in runs of `RUN`; none of an empty one."""
    starts = F.filter(F.sequence(F.lit(0), F.floor((F.size(items) - 1) / RUN).cast("int")), lambda k: (k >= 0) & (k * RUN < F.size(items)))
    return F.transform(starts, lambda k: F.slice(items, k * RUN + 1, RUN))


def _bound(value: Column, body) -> Column:
    """body(value), with value computed once instead of in each step of the lambdas of body."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _walked(steps: Column, kind: str, rank: int, least: int) -> Column:
    """(at, out): where the last match ends, and the matches whose value is long enough, from gaps and matches in order."""
    end = lambda acc, s: acc["at"] + s["gap"] + F.char_length(s["match"])
    span = lambda acc, s: F.struct((acc["at"] + s["gap"]).alias("start"), F.lit(rank).alias("rank"), F.lit(kind).alias("kind"), end(acc, s).alias("end"), s["value"].alias("value"))
    return F.aggregate(
        steps,
        F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast(SPAN).alias("out")),
        lambda acc, s: F.struct(end(acc, s).alias("at"), F.when(F.char_length(s["value"]) >= least, F.concat(acc["out"], F.array(span(acc, s)))).otherwise(acc["out"]).alias("out")),
    )


def located(text: Column, kind: str, rank: int, pattern: str, value_group: int = 0, least: int = 0) -> Column:
    """All matches from left to right with their places: the gaps between matches and their lengths give the starts. Many
    matches are walked run by run, so the work stays in proportion to their number."""
    value = lambda m: F.regexp_extract(m, pattern, value_group) if value_group else m
    pairs = F.zip_with(F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda g, m: F.struct(F.char_length(g).alias("gap"), m.alias("match"), F.when(m.isNotNull(), value(m)).alias("value")))
    steps = F.filter(pairs, lambda s: s["match"].isNotNull())  # the text behind the last match is dropped
    parts = F.transform(_bound(steps, _runs), lambda r: _walked(r, kind, rank, least))
    whole = F.aggregate(
        parts,
        F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast(f"array<{SPAN}>").alias("out")),
        lambda acc, p: F.struct((acc["at"] + p["at"]).alias("at"), F.concat(acc["out"], F.array(F.transform(p["out"], lambda s: s.withField("start", s["start"] + acc["at"]).withField("end", s["end"] + acc["at"])))).alias("out")),
    )
    return F.when(text.rlike(pattern), F.flatten(whole["out"])).otherwise(F.array().cast(SPAN))


def base_spans(text: Column) -> Column:
    return F.concat(located(text, "assign", 0, ASSIGN, 2, 8), located(text, "access", 1, ACCESS), located(text, "hex", 2, HEX))


def _steps(words: DataFrame) -> DataFrame:
    """Counts of pairs of neighbouring characters (codes under 128) over words that occur `n` times."""
    codes = F.transform(F.split("word", ""), lambda c: F.ascii(c))
    return (
        words.select(F.filter(codes, lambda c: (c > 0) & (c < 128)).alias("c"), "n")
        .where(F.size("c") > 1)
        .select(F.explode(F.transform(F.sequence(F.lit(1), F.size("c") - 1), lambda i: F.element_at("c", i) * 128 + F.element_at("c", i + 1))).alias("step"), "n")
        .groupBy("step")
        .agg(F.sum("n").alias("n"))
    )


def samples(docs: DataFrame, labels: DataFrame, max_docs: int | None = None) -> tuple[DataFrame, DataFrame]:
    """`word`, `n`: random strings and ordinary identifiers of labelled documents and how often they occur. Words are
    counted first, so that patterns and characters are looked at once per different word."""
    known = labels.where("quality in (0, 1) and doc_id is not null").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    chosen = F.broadcast(known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_docs)) if max_docs is not None else beside_texts(known)
    both = docs.select(F.col("doc_id").cast("bigint").alias("_id"), text_of().alias("_text")).join(chosen.withColumnRenamed("doc_id", "_id"), "_id")
    # a text that depends on the label keeps the patterns behind the join, away from the documents outside the sample
    sample = both.select("quality", F.when(F.col("quality") >= 0, F.col("_text")).alias("text"))
    counted = lambda rows: rows.groupBy("word").agg(F.count(F.lit(1)).alias("n"))
    random = counted(sample.select(F.explode(base_spans(F.col("text"))).alias("s")).select(F.col("s.value").alias("word")))
    words = counted(sample.where("quality = 1").select(F.explode(F.split("text", GAP)).alias("word")))
    once = F.when(F.col("n") > 0, F.col("word"))  # likewise behind the count
    plain = words.where((F.char_length("word") >= 6) & ~once.rlike(f"{ASSIGN}|{ACCESS}|{HEX}"))
    return random, plain.select(F.explode(F.array("word", F.upper("word"))).alias("word"), "n")  # shouting is ordinary too


def train(docs: DataFrame, labels: DataFrame, max_docs: int | None = None, even: float = 0.5, strange: float = 0.1, smooth: float = 0.5) -> list[float]:
    """Log-likelihood ratios of random against ordinary for 128 x 128 character steps."""
    tables = []
    for words in samples(docs, labels, max_docs):
        flat = [0.0] * (128 * 128)
        for step, n in _steps(words).collect():  # 16,384 rows at most
            flat[step] += n
        tables.append(flat)
    random, ordinary = tables
    if not any(ordinary):
        return [0.0] * (128 * 128)
    level = [smooth + math.fsum(ordinary[b::128]) for b in range(128)]
    total = math.fsum(level)
    share = lambda b: 1 / len(TOKEN_CHARS) if chr(b) in TOKEN_CHARS else 1e-6
    out = []
    for a in range(128):
        r, o = random[a * 128 : a * 128 + 128], ordinary[a * 128 : a * 128 + 128]
        nr, no = math.fsum(r), math.fsum(o)
        kinds = sum(x > 0 for x in o)
        for b in range(128):
            p = even * share(b) + (1 - even) * (r[b] / nr if nr else share(b))
            q = strange * share(b) + (1 - strange) * ((o[b] + kinds * level[b] / total) / (no + kinds) if no else level[b] / total)
            out.append(round(math.log(p / q), 6))
    return out


def ratio(word: Column, model: Column) -> Column:
    """Sum of the log-likelihood ratios of a word's steps."""
    return F.aggregate(
        F.transform(F.split(word, ""), lambda c: F.ascii(c)),
        F.struct(F.lit(0).alias("last"), F.lit(0.0).alias("sum")),
        lambda acc, c: F.struct(c.alias("last"), F.when((acc["last"] > 0) & (c > 0) & (c < 128), acc["sum"] + F.element_at(model, acc["last"] * 128 + c + 1)).otherwise(acc["sum"]).alias("sum")),
    )["sum"]


def looks_random(word: Column, model: Column) -> Column:
    per_step = F.when(word.rlike("[0-9]"), LEAST_PER_STEP).otherwise(LETTERS_PER_STEP)
    enough = ratio(word, model) >= F.greatest(F.lit(LEAST_TOTAL), per_step * (F.char_length(word) - 1))
    return word.rlike("[A-Za-z]") & enough  # digits alone are numbers


def _outside(tokens: Column, base: Column) -> Column:
    """The tokens that overlap no base span. A token meets the extents of runs of spans first, and only the spans of those it overlaps."""
    meets = lambda t, low, high: (low < t["end"]) & (t["start"] < high)
    extent = lambda r: F.struct(F.element_at(r, 1)["start"].alias("low"), F.array_max(F.transform(r, lambda s: s["end"])).alias("high"), r.alias("spans"))
    runs = F.transform(_bound(F.array_sort(base), _runs), extent)
    near = lambda t, r: meets(t, r["low"], r["high"]) & F.exists(r["spans"], lambda b: meets(t, b["start"], b["end"]))
    return _bound(F.struct(tokens.alias("tokens"), runs.alias("runs")), lambda x: F.filter(x["tokens"], lambda t: ~F.exists(x["runs"], lambda r: near(t, r))))


def _cut_run(text: Column, spans: Column, at: Column, mark: str) -> Column:
    """(at, out): the pieces of text from `at` to the end of some spans, with marks. They are cut from the part of the text
    between, so that not every piece is looked for from the start of the text."""
    until = F.greatest(at, F.array_max(F.transform(spans, lambda s: s["end"])))
    part = F.substring(text, (at + 1).cast("int"), (until - at).cast("int"))
    state = lambda now, out, acc: F.struct(now.alias("at"), out.alias("out"), acc["part"].alias("part"), acc["begin"].alias("begin"))
    piece = lambda acc, s: F.substring(acc["part"], (acc["at"] - acc["begin"] + 1).cast("int"), (s["start"] - acc["at"]).cast("int"))
    return F.aggregate(
        spans,
        F.struct(at.alias("at"), F.array().cast("array<string>").alias("out"), part.alias("part"), at.alias("begin")),
        lambda acc, s: F.when(s["start"] >= acc["at"], state(s["end"], F.concat(acc["out"], F.array(piece(acc, s), F.lit(mark))), acc)).otherwise(state(F.greatest(acc["at"], s["end"]), acc["out"], acc)),
    )


def without(text: Column, spans: Column, mark: str) -> Column:
    """The text with a mark in place of spans in order of their starts; overlapping ones are merged from the left."""
    both = lambda acc, got: F.struct(got["at"].alias("at"), F.concat(acc["out"], F.array(got["out"])).alias("out"))
    cut = F.aggregate(
        _bound(spans, _runs),
        F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast("array<array<string>>").alias("out")),
        lambda acc, r: _bound(_cut_run(text, r, acc["at"], mark), lambda got: both(acc, got)),
    )
    return _bound(cut, lambda c: F.concat(F.array_join(F.flatten(c["out"]), ""), F.substring(text, (c["at"] + 1).cast("int"), F.lit(2**31 - 1))))


def with_spans(rows: DataFrame, ratios: list[float], text: str = "_text") -> DataFrame:
    """rows with `_spans`: base spans of a text column, and random-looking tokens outside them, by start and kind."""
    model = F.split(F.lit(",".join(map(str, ratios))), ",").cast("array<double>")
    found = rows.withColumns({"_base": base_spans(F.col(text)), "_tokens": F.filter(located(F.col(text), "random", 3, CANDIDATE), lambda t: looks_random(t["value"], model))})
    return found.withColumn("_spans", F.array_sort(F.concat("_base", _outside(F.col("_tokens"), F.col("_base"))))).drop("_base", "_tokens")


def secret_spans(docs: DataFrame, labels: DataFrame, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    return with_spans(docs.select(*keep, text_of().alias("_text")), train(docs, labels)).select(*keep, F.col("_spans").alias("spans"))


def redact(docs: DataFrame, labels: DataFrame, mark: str = "<secret>") -> DataFrame:
    """The rows with each secret in `text` replaced by a mark; overlapping spans are merged from the left; null texts stay null."""
    found = with_spans(whole_rows(docs, "text"), train(docs, labels), "text")
    return found.select(F.col("_row").withField("text", F.when(F.size("_spans") > 0, without(F.col("text"), F.col("_spans"), mark)).otherwise(F.col("text"))).alias("_row")).select("_row.*")


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    found = secret_spans(docs, labels)
    told = lambda keep: F.concat_ws(",", F.transform(F.filter("spans", keep), lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))
    count = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("bigint").alias(f"n_{kind}")
    return found.select("doc_id", *map(count, BASE_KINDS), F.sha2(told(lambda s: s["rank"] < 3), 256).alias("base_sha256"), told(lambda s: s["rank"] >= 0).alias("spans"))
