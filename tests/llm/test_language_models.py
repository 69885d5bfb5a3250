"""Operators 3 and 4 against plain Python models."""

import math
import random
from collections import Counter, defaultdict

import pytest

from prefroute.llm import backoff, filed, perplexity

from .helpers import WORD, documents, frame, oracle, prose


def kneser_ney(sentences):
    c3 = Counter(t for s in sentences for t in zip(["<s>", "<s>", *s], ["<s>", *s], s, strict=False))
    c2 = Counter((v, w) for _, v, w in c3)
    c1 = Counter(w for _, w in c2)

    def discounts(c):
        n = [sum(x == k for x in c.values()) for k in (1, 2, 3, 4)]
        y = n[0] / (n[0] + 2 * n[1]) if n[0] else 0.5
        d = [k - (k + 1) * y * n[k] / n[k - 1] if n[k - 1] else k * 0.5 for k in (1, 2, 3)]
        return [min(max(x, 0.05), k - 0.05 * k) for k, x in enumerate(d, 1)]

    def layer(c):
        d, total, left = discounts(c), defaultdict(float), defaultdict(float)
        for g, n in c.items():
            context = g[:-1] if isinstance(g, tuple) else ()
            total[context] += n
            left[context] += d[min(n, 3) - 1]
        return lambda g, context, below: ((c[g] - d[min(c[g], 3) - 1]) / total[context] if g in c else 0) + (left[context] / total[context] if context in total else 1) * below

    l3, l2, l1 = layer(c3), layer(c2), layer(c1)
    return lambda u, v, w: l3((u, v, w), (u, v), l2((v, w), (v,), l1(w, (), 1 / (len(c1) + 1))))


def test_kneser_ney(spark):
    rng = random.Random(8)
    good = [prose(rng, 40) for _ in range(30)]
    p = kneser_ney([WORD.findall(t) for t in good])
    train = spark.createDataFrame([(i, t, "en") for i, t in enumerate(good)], "doc_id bigint, text string, lang string")
    model = perplexity.fit(perplexity.trigrams(perplexity.keyed(train)).where("w is not null").select("u", "v", "w"))
    rows = documents()
    for bound in (10**9, 0):  # joined map-side, and sharded
        got = perplexity.scored(perplexity.keyed(frame(spark, rows)), model, bound).collect()
        assert sum(r.copies for r in got) == len(rows)
        nll = {(r.doc_id, r.n_words): r.nll for r in got}
        for doc, text, *_ in rows:
            w = WORD.findall(text or "")
            want = -sum(math.log(p(*t)) for t in zip(["<s>", "<s>", *w], ["<s>", *w], w, strict=False)) / len(w) if w else None
            assert want is None and nll[doc, 0] is None or math.isclose(nll[doc, len(w)], want, rel_tol=1e-4)
    vocabulary = sorted({w for t in good for w in WORD.findall(t)})
    v = vocabulary[0]
    assert math.isclose(sum(p("<s>", v, w) for w in vocabulary) + p("<s>", v, "unseen"), 1, rel_tol=1e-9)


def test_verdicts(spark):
    rng = random.Random(6)
    rows = [(i, prose(rng, 80), "en", "a") for i in range(300)] + [(1000 + i, " ".join(w.upper() + "!!" for w in prose(rng, 80).split()), "en", "a") for i in range(20)] + documents()[5:8]
    labels = spark.createDataFrame([(i, 1, 0) for i in range(240)] + [(None, 1, 0), (4, None, 1)], "doc_id bigint, quality int, toxic int")
    docs = frame(spark, rows)
    kept = {r.doc_id: r.kept for r in perplexity.digest(docs, labels).collect()}
    assert all(kept[i] for i in range(8, 300)) and not any(kept[1000 + i] for i in range(20))
    out = perplexity.keep_good(docs, labels)
    assert out.columns == docs.columns and out.where("doc_id >= 1000").count() == 0 and out.where("doc_id between 8 and 299").count() == 292
    nothing = perplexity.digest(docs, labels.limit(0)).collect()
    assert len(nothing) == len(rows) and all(r.kept == (r.n_words > 0) for r in nothing)
    assert perplexity.digest(docs.limit(0), labels).count() == 0


def test_a_long_trusted_text_leaves_room(spark):
    rng = random.Random(9)
    first = spark.sql("select id from range(240) where pmod(xxhash64(id), 2) = 0 order by xxhash64(id) limit 1").first()[0]
    rows = [(i, prose(rng, 6000 if i == first else 80), "en", "a") for i in range(240)] + [(1000 + i, " ".join(w.upper() + "!!" for w in prose(rng, 80).split()), "en", "a") for i in range(20)]
    labels, docs = spark.createDataFrame([(i, 1, 0) for i in range(240)], "doc_id bigint, quality int, toxic int"), frame(spark, rows)
    training = perplexity.trusted(docs, labels, max_tokens=5000)[0].collect()
    words = {r.doc_id: len(r.h) - 2 for r in training}
    assert words[first] == 50 and len(words) > 90 and sum(words.values()) <= 5000
    kept = {r.doc_id: r.kept for r in perplexity.judged(docs, labels, max_tokens=5000).collect()}
    assert not any(kept[1000 + i] for i in range(20)) and sum(kept[i] for i in range(240)) > 230
    apart = spark.sql("select id as doc_id, 1 as quality, 0 as toxic from range(240) where pmod(xxhash64(id), 2) = 1")
    with pytest.raises(ValueError):
        perplexity.judged(docs, apart)


def test_the_sample_takes_its_800_000_words(spark):
    docs = frame(spark, [(i, "a b c d e f g h i j " * 45, "en", "a") for i in range(6000)])
    labels = spark.createDataFrame([(i, 1, 0) for i in range(6000)], "doc_id bigint, quality int, toxic int")
    sizes = [len(r.h) - 2 for r in perplexity.trusted(docs, labels)[0].collect()]
    assert sum(sizes) == 800_000 and len(sizes) == 1778


def test_the_whole_half_is_counted(spark):
    """Beyond 4,000 documents and 800,000 words, and all of a long text: the counts are those of every trusted word."""
    texts = {i: ("a b c d e " * 4000 if i < 20 else f"a b w{i}") for i in range(10_000)}
    docs = frame(spark, [(i, t, "en", "a") for i, t in texts.items()])
    labels = spark.createDataFrame([(i, 1, 0) for i in texts], "doc_id bigint, quality int, toxic int")
    half = [r[0] for r in spark.sql("select id from range(10000) where pmod(xxhash64(id), 2) = 0").collect()]
    training, held = perplexity.halves(docs, labels)
    assert training.selectExpr("sum(size(h) - 2)").first()[0] == sum(len(texts[i].split()) for i in half) and held.count() == 10_000 - len(half)
    rows = {t for i in half for w in [texts[i].split()] for t in zip(["", "", *w], ["", *w], w, strict=False)}
    assert perplexity.learned(docs, labels)[0].rows == len(rows)


def test_counts_in_files_equal_joins(spark, monkeypatch):
    """Many buckets and small pieces: the same trigrams and scores as by joins, with no table sent to the driver."""
    rng = random.Random(12)
    train = spark.createDataFrame([(i, prose(rng, 70), "en") for i in range(300)] + [(300, " ".join(["a b a c"] * 400), "en")], "doc_id bigint, text string, lang string")
    keyed = perplexity.keyed(train)
    model, plain = filed.fit(keyed, 6 * filed.BUCKET_WORDS * 60), perplexity.fit(perplexity.trigrams(keyed).where("w is not null").select("u", "v", "w"))
    assert model.rows == plain.rows and model.bits == 6 and len(model.tables) > 30 and math.isclose(model.unknown, plain.unknown, rel_tol=1e-9)
    rows = perplexity.keyed(frame(spark, documents()))
    key = lambda r: (str(r.doc_id), r.mark)
    want = {key(r): r for r in perplexity.scored(rows, plain, 0).collect()}
    monkeypatch.setattr(perplexity, "Packed", None)
    for r in perplexity.scored(rows, model, 0).collect():
        w = want[key(r)]
        assert r.n_words == w.n_words and (r.n_words == 0 or math.isclose(r.nll, w.nll, rel_tol=1e-5) and math.isclose(r.spread, w.spread, rel_tol=1e-3, abs_tol=1e-4))


def test_all_held_labels_set_the_limits(spark):
    rng = random.Random(10)
    held = [r[0] for r in spark.sql("select id from range(400) where pmod(xxhash64(id), 2) = 1 order by xxhash64(id)").collect()]
    rare = set(held[-50:])  # the last of the held half, in the order of the hash
    docs = frame(spark, [(i, prose(rng, 60), "fr" if i in rare else "en", "a") for i in range(400)])
    labels = spark.createDataFrame([(i, 1, 0) for i in range(400)], "doc_id bigint, quality int, toxic int")
    got = perplexity.judged(docs, labels, max_docs=20).collect()
    cut = {r.lang: r.cut for r in got}
    for lang in ("en", "fr"):
        x = sorted(r.adjusted for r in got if r.lang == lang and r.doc_id in set(held))
        assert math.isclose(cut[lang], x[math.ceil(perplexity.QUANTILE * len(x)) - 1], rel_tol=1e-9)


def backoff_reference(texts):
    docs = [WORD.findall(t or "") for t in texts]
    grams = [[Counter(tuple(d[i - k : i + 1]) for i in range(k, len(d))) for k in range(3)] for d in docs]
    total = [sum((g[k] for g in grams), Counter()) for k in range(3)]
    words = sum(map(len, docs))
    out = []
    for d, own in zip(docs, grams, strict=True):
        c = lambda *g: total[len(g) - 1][g] - own[len(g) - 1][g]  # noqa: E731, B023
        s = 0.0
        for i, w in enumerate(d):
            if i > 1 and c(*d[i - 2 : i + 1]):
                s += math.log(c(*d[i - 2 : i + 1]) / c(*d[i - 2 : i]))
            elif i > 0 and c(d[i - 1], w):
                s += math.log(c(d[i - 1], w) / c(d[i - 1])) + math.log(0.4) * (i > 1)
            else:
                s += math.log((c(w) or 0.5) / max(1, words - len(d))) + math.log(0.4) * min(i, 2)
        out.append(s)
    return out


def test_stupid_backoff(spark):
    rows = documents()
    got = sorted(((r.doc_id, r.n_words, round(r.log_score, 4)) for r in backoff.scores(frame(spark, rows)).collect()), key=repr)
    want = sorted(((r[0], len(WORD.findall(r[1] or "")), round(s, 4)) for r, s in zip(rows, backoff_reference([r[1] for r in rows]), strict=True)), key=repr)
    assert [g[:2] for g in got] == [w[:2] for w in want]
    assert all(math.isclose(g[2], w[2], abs_tol=2e-4) for g, w in zip(got, want, strict=True))
    for plan in ("rows", "packed"):
        same = sorted(((r.doc_id, r.n_words, round(r.log_score, 4)) for r in backoff.scores(frame(spark, rows), plan=plan).collect()), key=repr)
        assert same == got
        assert backoff.scores(frame(spark, rows).limit(0), plan=plan).count() == 0
    assert backoff.scores(frame(spark, rows).limit(0)).count() == 0
    assert backoff.scores(frame(spark, rows[:1])).first().n_words == len(WORD.findall(rows[0][1]))


def test_stupid_backoff_sql(spark):
    import pyarrow as pa

    rows = documents()
    table = pa.table({"doc_id": pa.array([r[0] for r in rows], pa.int64()), "text": [r[1] for r in rows]})
    want = sorted(oracle(backoff.ORACLE, documents=table).fetchall(), key=repr)
    got = sorted((tuple(r) for r in backoff.digest(frame(spark, rows)).collect()), key=repr)
    assert [g[:2] for g in got] == [w[:2] for w in want] and all(math.isclose(g[2], w[2], abs_tol=2e-4) for g, w in zip(got, want, strict=True))


def test_a_row_that_occurs_very_often(spark):
    rows = documents() + [(None, "the same words in every row", "en", "a")] * 400
    docs = frame(spark, rows).repartition(3)
    assert backoff.merged(docs.selectExpr("doc_id", "coalesce(text, '') as text")).count() < 80
    want = sorted(round(s, 3) for s in backoff_reference([r[1] for r in rows]))
    for plan in ("rows", "packed"):
        got = sorted(round(r.log_score, 3) for r in backoff.scores(docs, plan=plan).collect())
        assert len(got) == len(want) and all(math.isclose(a, b, abs_tol=2e-3) for a, b in zip(got, want, strict=True))
