"""Operators 5 and 6 against brute force."""

import random
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from prefroute.llm import simhash, substrings
from prefroute.llm.components import components

from .helpers import WORD, documents, frame, oracle, prose, sha


def rows_with_copies():
    rng, rows = random.Random(11), documents(80)
    base = prose(rng, 300).split()
    for i in range(40):
        words = base[:]
        for _ in range(i % 4):
            words[rng.randrange(len(words))] = "changed"
        rows.append((500 + i, " ".join(words), "en", "a"))
    return rows


def lower(text):
    return text.translate({i: i + 32 for i in range(65, 91)})


def reference(text):
    words = WORD.findall(lower(text))
    if not words:
        return 0
    h = [xxh64_intdigest(" ".join(words[i : i + 4]).encode(), 42) for i in range(max(1, len(words) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_fingerprints_and_components(spark):
    rows = rows_with_copies()
    fps = [reference(r[1] or "") for r in rows]
    parent = list(range(len(rows)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, j in combinations(range(len(rows)), 2):
        if (fps[i] ^ fps[j]).bit_count() <= 4:
            parent[find(i)] = find(j)
    least = {}
    for i, r in enumerate(rows):
        k = find(i)
        least[k] = min(x for x in (least.get(k), r[0]) if x is not None) if (least.get(k), r[0]) != (None, None) else None
    want = sorted(((r[0], f"{fps[i]:016x}", least[find(i)]) for i, r in enumerate(rows)), key=repr)
    got = simhash.digest(frame(spark, rows)).collect()
    assert sorted(((r.doc_id, r.fingerprint, r.component_id) for r in got), key=repr) == want
    kept = simhash.keep_one(frame(spark, rows))
    assert kept.columns == frame(spark, rows).columns and kept.count() == len({find(i) for i in range(len(rows))})
    assert simhash.digest(frame(spark, rows).limit(0)).count() == 0


@pytest.mark.parametrize("hot", [0, 3, 128])
def test_links_keep_every_component(spark, hot, monkeypatch):
    monkeypatch.setattr(simhash, "SLICE", 16)
    rng = random.Random(2)
    points = {rng.getrandbits(64) for _ in range(60)}
    for p in list(points)[:6]:
        for _ in range(25):
            for _ in range(rng.randint(1, 5)):
                p ^= 1 << rng.randrange(64)
            points.add(p)
    points = sorted(points)
    signed = [p - (1 << 64) if p >> 63 else p for p in points]
    got = components(simhash.links(spark.createDataFrame([(p,) for p in signed], "fp bigint"), hot=hot)).collect()
    root = {r.node: r.root for r in got}
    a = np.array(points, dtype=np.uint64)
    near = np.bitwise_count(a[:, None] ^ a[None]) <= 4
    label = np.array(signed)
    while True:
        new = np.array([label[row].min() for row in near])
        if (new == label).all():
            break
        label = new
    assert [root.get(p, p) for p in signed] == label.tolist()


def test_manhattan_distance_is_a_lower_bound(spark):
    rng = random.Random(4)
    pairs = [(rng.getrandbits(63), rng.getrandbits(63)) for _ in range(50)]
    df = spark.createDataFrame(pairs, "a bigint, b bigint")
    from pyspark.sql import functions as F

    for r in df.select("a", "b", F.bit_count(simhash.unary_counts(F.col("a")).bitwiseXOR(simhash.unary_counts(F.col("b")))).alias("m")).collect():
        pop = lambda x: [(x >> 2 * i & 3).bit_count() for i in range(32)]
        assert r.m == sum(abs(x - y) for x, y in zip(pop(r.a), pop(r.b), strict=True)) <= (r.a ^ r.b).bit_count()


def strip_reference(rows):
    first = {}
    docs = [(r[0] if r[0] is not None else 2**63, WORD.findall(r[1] or "")) for r in rows]
    for d, w in docs:
        for i in range(len(w) - 12):
            k = tuple(w[i : i + 13])
            first[k] = min(d, first.get(k, d))
    out = []
    for (d, w), r in zip(docs, rows, strict=True):
        gone = {i + k for i in range(len(w) - 12) if first[tuple(w[i : i + 13])] < d for k in range(13)}
        out.append((r[0], len(w), len(gone), sha(" ".join(x for i, x in enumerate(w) if i not in gone))))
    return sorted(out, key=repr)


@pytest.mark.parametrize("flush", [48_000_000, 3_000])
def test_substrings(spark, flush, monkeypatch):
    rows = rows_with_copies()
    random.Random(1).shuffle(rows)
    monkeypatch.setattr(substrings.repeated_windows, "__defaults__", (13, 1_000, flush))
    got = substrings.digest(frame(spark, rows).repartition(3)).collect()
    assert sorted((tuple(r) for r in got), key=repr) == strip_reference(rows)
    text = substrings.strip(frame(spark, rows)).count()
    assert text == len(rows) and substrings.digest(frame(spark, rows).limit(0)).count() == 0


@pytest.mark.parametrize("doc_id", [None, 9])
@pytest.mark.parametrize("most", [1_000_000, 0])
def test_texts_of_one_id_whose_short_hashes_are_equal(spark, doc_id, most, monkeypatch):
    monkeypatch.setattr(substrings.keyed, "__defaults__", (most,))
    passage, other = "one two three four five six seven eight nine ten eleven twelve thirteen", "this other text has thirteen words of its own that nobody else uses"
    a, b = f"270752 {passage}", f"15355 {other}"
    assert (xxh64_intdigest(a.encode(), 42) ^ xxh64_intdigest(b.encode(), 42)) & 0xFFFFFFFF == 0
    rows = [(1, passage, "en", "a"), (2, other[:-5], "en", "a"), (doc_id, a, "en", "a"), (doc_id, b, "en", "a"), (doc_id, a, "en", "a")]
    assert sorted((tuple(r) for r in substrings.digest(frame(spark, rows)).collect()), key=repr) == strip_reference(rows)


def test_substring_sql(spark):
    import pyarrow as pa

    rows = [r for r in rows_with_copies() if r[0] is not None]
    seen, unique = set(), []
    for r in rows:
        if r[0] not in seen:
            seen.add(r[0])
            unique.append(r)
    table = pa.table({"doc_id": [r[0] for r in unique], "text": [r[1] for r in unique]})
    assert sorted(oracle(substrings.ORACLE, documents=table).fetchall(), key=repr) == strip_reference(unique)


def test_equal_hashes_of_different_windows(monkeypatch):
    import xxhash

    monkeypatch.setattr(xxhash, "xxh64_intdigest", lambda *a: 7)
    words = [b"w%d" % i for i in range(14)]
    records = {(1, b" ".join(words[:13])): (1, [(11, 0, 1)]), (1, b" ".join(words)): (2, [(22, 0, 2)])}
    load = [r[1] for r in substrings._pack(records, [], 4)]
    assert substrings._repeated(load, 13).tolist() == [[2, 22, 0, 1]]


def test_colliding_window_hashes_are_told_apart():
    import numpy as np

    class Colliding(substrings.Rolling):
        def windows(self, raw, width):
            h, *rest = super().windows(raw, width)
            return h % np.uint64(3), *rest

    chosen, words = random.Random(5), [b"w%d" % i for i in range(60)]
    texts = [(chosen.randint(0, 9), words[(at := chosen.randint(0, 30)) : at + chosen.randint(13, 29)]) for _ in range(30)]
    records = {}
    for mark, (order, w) in enumerate(texts):
        key = (1, b" ".join(w))
        if key not in records:
            records[key] = (order, [(mark, 0, len(w) - 12)])
    load = [r[1] for r in substrings._pack(records, [], 4)]
    first = {}
    for (_, s), (order, _) in records.items():
        w = s.split()
        for i in range(len(w) - 12):
            first[tuple(w[i : i + 13])] = min(first.get(tuple(w[i : i + 13]), 99), order)
    want = {(order, p[0], i) for (_, s), (order, (p,)) in records.items() for i in range(p[2]) if first[tuple(s.split()[i : i + 13])] < order}
    for rolling in (substrings.Rolling(), Colliding()):
        got = substrings._repeated(load, 13, rolling).tolist()
        assert {(o, m, i) for o, m, f, e in got for i in range(f, e)} == want


def test_only_hot_fingerprints_are_broadcast(spark):
    """Tables in proportion to the documents are merged: broadcast, each of them would pass through the driver."""
    docs = spark.createDataFrame([(i, f"some words of text {i % 7} and more {i % 3}") for i in range(60)], "doc_id bigint, text string")
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    points = spark.range(50).select((F.col("id") * 977).alias("fp"))
    assert "BroadcastHashJoin" not in plan(simhash.links(points))
    told = plan(simhash.grouped(docs))
    assert told.count("BroadcastHashJoin") == 2 and "SortMergeJoin" in told
