import math
import random
from collections import Counter, defaultdict

import numpy as np

from prefroute.llm import mixing, rules

from .helpers import WORD, documents, frame, prose


def counts(text):
    words = WORD.findall(text)
    windows = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
    c = Counter(windows)
    covered = {i + k for i, w in enumerate(windows) if c[w] > 1 for k in range(5)}
    lines, seen, dups = text.split("\n"), set(), 0
    for line in lines:
        if WORD.search(line):
            dups += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), sum(x in "#*$%&|<>" for x in text), dups, len(covered)


def labels(spark, rows, bad=()):
    return spark.createDataFrame([(r[0], int(r[0] not in bad), 0) for r in rows if r[0] is not None] + [(None, 0, 0), (1, None, None)], "doc_id bigint, quality int, toxic int")


def test_rules(spark):
    rng, rows = random.Random(5), documents()
    rows += [(3000 + i, " ".join(w + "$$$" for w in prose(rng, 60).split()), "en", "a") for i in range(80)]
    rows += [(4000 + i, prose(rng, 60), "en", "a") for i in range(80)]
    rows.append((5000, "a b c d e a b c d e a\nq\nq", "en", "a"))
    bad = set(range(3000, 3080))
    got = rules.digest(frame(spark, rows), labels(spark, rows, bad)).collect()
    want = sorted(((r[0], *counts(r[1] or "")) for r in rows), key=repr)
    assert sorted(((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in got), key=repr) == want
    for r in got:
        assert r.base_failed == (r.n_words < 10 or 100 * r.n_repeat_words > 20 * r.n_words) and not (r.base_failed and r.kept)
    kept = {r.doc_id: r.kept for r in got}
    assert sum(kept[k] for k in bad) == 0 and all(kept[k] for k in range(4000, 4080))
    few = rules.digest(frame(spark, rows), labels(spark, rows).limit(3)).collect()
    assert all(r.kept == (not r.base_failed) for r in few)
    assert rules.digest(frame(spark, rows).limit(0), labels(spark, rows)).count() == 0


def test_all_good_rows_outside_the_fit_set_the_threshold(spark):
    rng = random.Random(12)
    rows = [(i, prose(rng, 60) if i < 300 else " ".join(w + "$" * (1 + i % 3) for w in prose(rng, 60).split()), "en", "a") for i in range(600)]
    order = [r[0] for r in spark.sql("select id from range(600) order by xxhash64(id), id").collect()]
    odd = {i for i in order[120:] if i >= 300 and i % 5 == 0}  # look bad, are labelled good, and lie outside the first 120 rows
    docs, marks = frame(spark, rows), labels(spark, rows, {i for i in range(300, 600) if i not in odd})
    model, got = rules.train(docs, marks, max_rows=120, spare=0.02)
    fitted = set(sorted(order[:120])[::2])
    badness = sorted(r.badness for r in got.collect() if r.doc_id not in fitted and (r.doc_id < 300 or r.doc_id in odd))
    want = badness[math.ceil(0.98 * len(badness)) - 1]
    assert want > 0 and math.isclose(model.threshold, want + 1e-9)
    assert all(r.kept == (not r.base_failed and r.badness <= model.threshold) for r in got.collect())


def test_trees_are_monotone_and_flat_scoring_is_right():
    rng = np.random.default_rng(0)
    x = rng.random((600, 3))
    y = ((x[:, 0] + 0.4 * rng.random(600) + np.where(x[:, 1] > 0.5, 0.3, 0)) > 0.9).astype(float)
    model = rules.fit_trees(x, y, monotone=(1, 0, -1), trees=25)
    assert ((model.raw(x) > 0) == (y > 0)).mean() > 0.85
    for j, sign in ((0, 1), (2, -1)):
        line = np.repeat(x[:50], 40, axis=0)
        line[:, j] = np.tile(np.linspace(-0.1, 1.1, 40), 50)
        assert (sign * np.diff(model.raw(line).reshape(50, 40), axis=1) >= -1e-12).all()
    for row in x[:20]:
        total = model.start
        for f, c, leaf in zip(model.feature, model.cut, model.leaf, strict=True):
            node = 0
            while node < 7:
                node = 2 * node + 1 + int(row[f[node]] > c[node])
            total += leaf[node - 7]
        assert math.isclose(total, model.raw(row[None])[0])


def shared(sizes):
    order = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(order)}
    target, rest, free = {}, 1.5 * sum(sizes.values()), set(order)
    while free:
        level = rest / sum(weight[s] for s in free)
        over = {s for s in free if weight[s] * level > 2 * sizes[s]}
        for s in over or free:
            target[s] = 2.0 * sizes[s] if over else weight[s] * level
        rest -= sum(target[s] for s in over)
        free = free - over if over else set()
    return target


def dual(sizes, target):
    """The multiplier by bisection."""
    low, high = -50.0, 50.0
    rate = lambda m: np.exp(np.minimum(np.log(2.0), m * sizes))
    for _ in range(300):
        mid = (low + high) / 2
        low, high = (mid, high) if (sizes * rate(mid)).sum() < target else (low, mid)
    return rate((low + high) / 2)


def test_mixing(spark):
    rng, rows = random.Random(9), documents(200)
    rows += [(7000, "one two three", "en", "lonely"), (7001, None, "en", "empty")] + [(8000 + i, prose(rng, rng.choice([5, 30, 90])), "en", "hot") for i in range(400)]
    rows += [(None, "the same row again and again", "en", "hot")] * 90 + [(8000, "the same row again and again", "en", "hot")] * 30
    got = mixing.mix(frame(spark, rows), cell_rows=40, chunk=7).collect()
    size = lambda r: len(WORD.findall(r[1] or ""))
    assert Counter((r.doc_id, r.source, r.size) for r in got) == Counter((r[0], r[3], size(r)) for r in rows)
    sizes = defaultdict(int)
    for r in rows:
        sizes[r[3]] += size(r)
    target, taken = shared(sizes), defaultdict(int)
    for r in got:
        assert 0 <= r.taken <= 2 * r.size and r.source_size == sizes[r.source] and math.isclose(r.target, target[r.source], rel_tol=1e-9, abs_tol=1e-9)
        taken[r.source] += r.taken
    for s, t in target.items():
        assert abs(taken[s] - t) <= 1, s
        own = [r for r in got if r.source == s and r.size]
        if own and t < 2 * sizes[s]:  # rates of the convex dual, found by bisection
            want = dual(np.array([r.size for r in own], float), t)
            assert np.abs(np.array([r.rate for r in own]) - want).max() < 1e-6
    assert len({round(r.rate, 6) for r in got if r.source == "hot"}) > 3
    cut = sum(r.size > 0 and r.taken % r.size > 0 for r in got)
    assert cut <= 4 * len(target)
    again = mixing.mix(frame(spark, rows[::-1]).repartition(5), cell_rows=40).collect()
    assert Counter((r.doc_id, r.source, r.size, r.taken) for r in again) == Counter((r.doc_id, r.source, r.size, r.taken) for r in got)
    assert mixing.mix(frame(spark, rows).limit(0)).count() == 0
    assert [r.taken for r in mixing.mix(frame(spark, [(1, None, "en", "a"), (2, "", "en", "b")])).collect()] == [0, 0]
