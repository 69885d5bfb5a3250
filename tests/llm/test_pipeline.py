from collections import defaultdict
from itertools import combinations

import pytest

import corpus_pipeline
from prefroute.llm import contamination, perplexity

from .helpers import WORD
from .test_copies import reference
from .test_rules_mixing import shared
from .test_spans import secret_reference


def test_pipeline_on_the_small_tables(spark):
    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    columns, n = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, d)
        assert docs.columns == columns, name
    assert 0.5 * n < docs.count() <= n
    out = corpus_pipeline.run(spark, d).collect()
    assert len(out) == docs.count() and all(0 <= r.taken <= 2 * r.size for r in out)


def test_stages_equal_brute_force(spark, tmp_path):
    """Each stage on the rows that the stage before it kept, against plain versions of its rule."""
    d = "/root/testdata/sf0.001"
    stages, docs, seen = dict(corpus_pipeline.STAGES), spark.read.parquet(f"{d}/documents.parquet"), {}
    rows = lambda df: {r.doc_id: r for r in df.collect()}
    before = rows(docs)
    for name in ("quality", "near_dedup", "decontamination", "secrets"):
        stages[name](spark, docs, d).write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        seen[name] = rows(docs)

    verdict = {r.doc_id: r.kept for r in perplexity.judged(spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")).collect()}
    assert set(seen["quality"]) == {i for i in before if verdict[i]}

    prints = {i: reference(r.text or "") for i, r in seen["quality"].items()}
    root = {i: i for i in prints}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in combinations(sorted(prints), 2):
        if (prints[i] ^ prints[j]).bit_count() <= 4:
            a, b = sorted((find(i), find(j)))
            root[b] = a
    assert set(seen["near_dedup"]) == {i for i in root if root[i] == i}

    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{d}/benchmark.parquet").collect() if r.item_id is not None and r.text]
    index = contamination.Index(items)

    def leaks(text):
        words = (text or "").encode().lower().split()
        for at in range(0, max(1, len(words) - index.step), index.step):
            part = words[at : at + index.length]
            have = {index.vocabulary[w] for w in part if w in index.vocabulary}
            for k in range(len(index.ids)):
                score = sum(x for t, x in weights[k].items() if t in have)
                if score >= contamination.THRESHOLD - 1e-9 and all(x >= y for x, y in zip(index.verify(k, part), (contamination.SHINGLES, contamination.OVERLAP, contamination.OVERLAP), strict=True)):
                    return True
        return False

    weights = [{} for _ in index.ids]
    for t in range(len(index.vocabulary)):
        for at in range(index.starts[t], index.starts[t + 1]):
            weights[index.item[at]][t] = index.impact[at]
    assert set(seen["decontamination"]) == {i for i, r in seen["near_dedup"].items() if not leaks(r.text)}

    assert set(seen["secrets"]) == set(seen["decontamination"])
    for i, r in seen["secrets"].items():
        text, at, out = seen["decontamination"][i].text, 0, []
        for a, _, _, b in secret_reference(text or ""):
            if a >= at:
                out += [text[at:a], "<secret>"]
            at = max(at, b)
        assert r.text == (text if text is None else "".join([*out, text[at:]])) and r.n_chars == (None if text is None else len(r.text))

    taken, sizes, target = defaultdict(int), defaultdict(int), {}
    mixed = corpus_pipeline.mixed(spark, docs, d).collect()
    assert sorted(r.doc_id for r in mixed) == sorted(seen["secrets"])
    for r in mixed:
        source = seen["secrets"][r.doc_id].source
        size = len(WORD.findall(seen["secrets"][r.doc_id].text or ""))
        assert r.size == size and 0 <= r.taken <= 2 * size
        taken[source], sizes[source], target[source] = taken[source] + r.taken, sizes[source] + size, r.target
    want = shared(sizes)
    assert all(abs(target[s] - want[s]) < 1e-6 * max(1, want[s]) and abs(taken[s] - want[s]) <= 1 for s in sizes)


def test_the_quality_stage_takes_no_sample(spark, monkeypatch):
    monkeypatch.setattr(corpus_pipeline.perplexity, "trusted", lambda *_, **__: pytest.fail("a sample was taken"))
    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    assert 0 < corpus_pipeline.good(spark, docs, d).count() <= docs.count()
