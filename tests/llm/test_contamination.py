import random

from prefroute.llm import contamination

from .helpers import documents, frame, prose


def benchmark(rng):
    return [(i, prose(rng, rng.randint(14, 60))) for i in range(60)]


def exact(index, terms):
    """Scores by reading every posting."""
    score = [0.0] * len(index.ids)
    for t in terms:
        for at in range(index.starts[t], index.starts[t + 1]):
            score[index.item[at]] += index.impact[at]
    return score


def test_search_equals_brute_force():
    rng = random.Random(1)
    items = benchmark(rng)
    index = contamination.Index(items, block=4)
    for _ in range(200):
        words = []
        for _ in range(3):
            w = index.words[rng.randrange(len(index.words))]
            words += w[: rng.randint(0, len(w))]
        terms = {index.vocabulary[w] for w in words + [b"the", b"in"] if w in index.vocabulary}
        weight = exact(index, terms)
        for least in (0.3, 0.5, 0.7):
            want = {k: round(s, 9) for k, s in enumerate(weight) if s >= least - 1e-9}
            assert {k: round(s, 9) for k, s in index.search(terms, least)} == want


def test_search_reads_a_small_part_of_the_index():
    rng = random.Random(4)
    word = lambda: f"w{int(30_000 * rng.random() ** 3)}"
    items = [(i, " ".join(word() for _ in range(rng.randint(14, 60)))) for i in range(2000)]
    index = contamination.Index(items)
    read = found = 0
    for n in range(300):
        words = [word().encode() for _ in range(90)] + (index.words[rng.randrange(2000)] if n % 10 == 0 else [])
        terms = {index.vocabulary[w] for w in words if w in index.vocabulary}
        want = {k: round(s, 9) for k, s in enumerate(exact(index, terms)) if s >= 0.7 - 1e-9}
        index.touched = 0
        assert {k: round(s, 9) for k, s in index.search(terms, 0.7)} == want
        read, found = read + index.touched, found + len(want)
    assert found >= 30 and read / 300 < 0.1 * len(index.impact)


def test_leaks(spark):
    rng, rows = random.Random(2), documents()
    items = benchmark(rng) + [(99, None), (98, ""), (None, "no id here at all")]
    for i in range(60):
        words = prose(rng, rng.choice([0, 30, 700])).split()
        at = rng.randint(0, len(words))
        leak = items[i][1].split()
        if i % 3 == 1:
            leak[len(leak) // 2] = "edited"
        rows.append((600 + i, " ".join(words[:at] + leak + words[at:]), "en", "a"))
        rows.append((700 + i, prose(rng, 300) + " " + " ".join(items[i][1].split()[: len(items[i][1].split()) // 2]), "en", "a"))
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    got = {(r.doc_id, r.item_id) for r in contamination.digest(frame(spark, rows), bench).collect()}
    assert got == {(600 + i, i) for i in range(60)}
    kept = contamination.clean(frame(spark, rows), bench)
    assert kept.columns == frame(spark, rows).columns and kept.count() == len(rows) - 60
    parts = list(contamination.indexes(bench, part_items=7))
    assert sum(len(i.ids) for i in parts) == 60 and len(parts) == 9
    columns = ("doc_id", "item_id", "start", "score")
    whole = sorted((tuple(r[c] for c in columns) for r in contamination.leaked(frame(spark, rows), bench).collect()), key=repr)
    assert sorted((tuple(r[c] for c in columns) for r in contamination.leaked(frame(spark, rows), bench, part_items=7).collect()), key=repr) == whole
    assert contamination.clean(frame(spark, rows), bench, part_items=7).count() == len(rows) - 60
    assert contamination.digest(frame(spark, rows).limit(0), bench).count() == 0 and contamination.digest(frame(spark, rows), bench.limit(0)).count() == 0
