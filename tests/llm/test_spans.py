"""Operators 1 and 9 against regular expressions."""

import random
import re

import pytest
from pyspark.sql import functions as F

from prefroute.llm import pii, secrets

from .helpers import documents, frame, prose, sha

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
ASSIGN = re.compile(r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A)
digits = lambda s: [int(c) for c in s if c in "0123456789"]


def luhn(s):
    d = digits(s)[::-1]
    return sum(d[::2] + [x * 2 - 9 * (x > 4) for x in d[1::2]]) % 10 == 0


def pii_reference(text):
    return (
        [("email", m) for m in EMAIL.finditer(text)]
        + [("ip", m) for m in IP.finditer(text) if all(int(p) <= 255 for p in m[0].split("."))]
        + [("card", m) for m in CARD.finditer(text) if 16 <= len(digits(m[0])) <= 19 and luhn(m[0])]
        + [("phone", m) for m in PHONE.finditer(text) if 8 <= len(digits(m[0])) <= 15]
    )


def secret_reference(text):
    found = [(m.start(), 0, "assign", m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 8]
    found += [(m.start(), 1, "access", m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text) if len(m[0]) >= 16]
    found += [(m.start(), 2, "hex", m.end()) for m in re.finditer(r"[0-9a-f]+", text) if len(m[0]) >= 32]
    return sorted(found)


def noise(rng, alphabet, n):
    return "".join(rng.choice(alphabet) for _ in range(n))


def test_pii_parsers_equal_the_patterns_on_noise():
    automaton, rng = pii.build_automaton(), random.Random(7)
    for _ in range(4000):
        text = noise(rng, ["a", "@", ".", "-", "+", " ", "(", "1", "2", "0", "255", "4539578763621486", "é", "x@y.z", "1.2.3.4"], rng.randint(0, 30))
        got = [(k, *s) for k, spans in pii.find_spans(text, automaton).items() if k in pii.BASE_KINDS for s in spans]
        assert got == [(k, m.start(), m.end()) for k, m in pii_reference(text)], text


def test_pii_added_kinds():
    automaton = pii.build_automaton()
    text = "see https://bob:pw1@host.example/x IBAN: GB82 WEST 1234 5698 7654 32 and SSN 219-09-9999, ssn 000-12-1234"
    got = pii.find_spans(text, automaton)
    assert [text[a:b] for k in pii.MORE_KINDS for a, b in got[k]] == ["https://bob:pw1@host.example", "GB82 WEST 1234 5698 7654 32", "219-09-9999"]
    assert pii.find_spans("0" * 6000 + ".1.2.3", automaton)["ip"] == [(0, 6006)]


def test_pii_digest(spark):
    rows = documents()
    rows[13] = (13, "mail a.b@c.de, +1 (555) 123-4567 or 10.0.0.300 and 4539 5787 6362 1486 \U0001f600 x@y.z", "en", "a")
    got = pii.digest(frame(spark, rows)).collect()
    want = []
    for doc, text, *_ in rows:
        spans = [f"{k}:{m.start()}:{m.end()}" for k, m in pii_reference(text or "")]
        want.append((doc, sha(",".join(spans)), ",".join(spans)))
    assert sorted(((r.doc_id, r.base_sha256, r.spans) for r in got), key=repr) == sorted(want, key=repr)
    assert pii.digest(frame(spark, rows).limit(0)).count() == 0
    text = {r.doc_id: r.text for r in pii.redact(frame(spark, rows)).collect()}
    assert text[13] == "mail <email>, <phone> or 10.0.0.300 and <card> \U0001f600 <email>" and text[5] is None


@pytest.fixture(scope="module")
def secret_rows():
    rng, rows = random.Random(3), documents()
    pieces = ["token", "Secret", "=", ":", " ", '"', "abcdefgh", "api_key", "APIKEY", "deadbeef" * 4, "AKIA", "AKIAABCDEFGH1234", "zz", "é", "\n", "passwd= ", "0" * 40]
    rows += [(1000 + i, noise(rng, pieces, rng.randint(0, 12)), "en", "a") for i in range(300)]
    rows.append((2000, prose(rng, 40) + " x9fQ2LmZ0vKp7TtR4uWc1Yb8 " + prose(rng, 40), "en", "a"))
    rows.append((2001, prose(rng, 20) + " internationalisation-of-2nd-things", "en", "a"))
    return rows


def labelled(spark, rows):
    return spark.createDataFrame([(r[0], 1, 0) for r in rows if r[0] is not None and r[0] < 60] + [(None, 1, 0), (3, None, None)], "doc_id bigint, quality int, toxic int")


def test_secret_digest(spark, secret_rows):
    got = secrets.digest(frame(spark, secret_rows), labelled(spark, secret_rows)).collect()
    want = [(doc, sha(",".join(f"{k}:{a}:{b}" for a, _, k, b in secret_reference(text or "")))) for doc, text, *_ in secret_rows]
    assert sorted(((r.doc_id, r.base_sha256) for r in got), key=repr) == sorted(want, key=repr)
    spans = {r.doc_id: r.spans for r in got}
    assert spans[2000].startswith("random:") and "random" not in spans[2001]
    assert secrets.digest(frame(spark, secret_rows).limit(0), labelled(spark, secret_rows).limit(0)).count() == 0


def test_secret_redaction(spark, secret_rows):
    rows = {r.doc_id: r.text for r in secrets.redact(frame(spark, secret_rows), labelled(spark, secret_rows)).collect()}
    for doc, text, *_ in secret_rows:
        if doc is not None and 1000 <= doc < 2000:
            out, at = [], 0
            for a, _, _, b in secret_reference(text):
                if a >= at:
                    out += [text[at:a], "<secret>"]
                at = max(at, b)
            assert rows[doc] == "".join([*out, text[at:]])
    assert rows[5] is None and rows[2000].count("<secret>") == 1


def test_models_come_from_labelled_samples(spark):
    rng = random.Random(5)
    key = lambda n: noise(rng, "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", n)
    rows = [(i, prose(rng, 60) + (f" secret={key(24)} and {noise(rng, '0123456789abcdef', 40)}" if i % 3 == 0 else ""), "en", "a") for i in range(150)]
    hidden = [(500 + i, prose(rng, 30) + " " + key(rng.randint(18, 40)) + " " + prose(rng, 30), "en", "a") for i in range(100)]
    plain = [(700 + i, prose(rng, 30) + " " + prose(rng, 12, False).replace(" ", "-") + " " + prose(rng, 8, False).replace(" ", ""), "en", "a") for i in range(100)]
    marks = spark.createDataFrame([(i, 1, 0) for i in range(150)], "doc_id bigint, quality int, toxic int")
    words = [{r.word for r in s.collect()} for s in secrets.samples(frame(spark, rows + hidden), marks)]
    assert len(words[0]) == 100 and not words[0] & words[1] and all(len(w) >= 6 for w in words[1])
    found = {r.doc_id: len(r.spans) for r in secrets.secret_spans(frame(spark, rows + hidden + plain), marks).collect()}
    assert sum(found[500 + i] for i in range(100)) >= 95 and sum(found[700 + i] for i in range(100)) <= 2
    assert sum(found[i] for i in range(150)) == 100
    assert secrets.train(frame(spark, rows), marks.limit(0)) == [0.0] * (128 * 128)


def test_all_labelled_documents_train(spark):
    """Beyond 20,000 labelled documents: each of them gives its words and its random strings."""
    n = 20_400
    docs = spark.range(n).selectExpr("id as doc_id", "concat('number', id, ' secret=Value', 10000 + id) as text")
    marks = spark.range(n).selectExpr("id as doc_id", "1 as quality", "0 as toxic")
    random, plain = secrets.samples(docs, marks)
    assert random.count() == n and plain.count() == 2 * n


def test_a_text_with_many_secrets(spark):
    text = " ".join(f"token={i:08d}" for i in range(30_000))
    got = secrets.secret_spans(frame(spark, [(1, text, "en", "a")]), labelled(spark, [])).first().spans
    assert [(s.start, s.end) for s in got] == [(15 * i, 15 * i + 14) for i in range(30_000)]
    long = " ".join(f"é secret={'%08x' % i * 5} village {'%08x' % (i * 7919) * 5}" for i in range(6000)) + " end"
    out = secrets.redact(frame(spark, [(1, long, "en", "a"), (2, "nothing here", "en", "a")]), labelled(spark, []))
    text = {r.doc_id: r.text for r in out.collect()}
    assert text[1] == " ".join(["é <secret> village <secret>"] * 6000) + " end" and text[2] == "nothing here"


def test_tokens_between_runs_of_base_spans(spark):
    """Tokens outside base spans are found, those that overlap one are not, whatever run the base span is in."""
    spans = lambda pairs: [(a, 0, "x", b, "") for a, b in pairs]
    rng = random.Random(9)
    for n in (0, 1, secrets.RUN - 1, secrets.RUN, secrets.RUN + 1, 700):
        base = [(a, a + rng.randint(1, 40)) for a in (rng.randint(0, 30 * n + 30) for _ in range(n))]
        tokens = sorted((a, a + rng.randint(1, 12)) for a in (rng.randint(0, 30 * n + 60) for _ in range(400)))
        row = spark.createDataFrame([(spans(tokens), spans(base))], f"t {secrets.SPAN}, b {secrets.SPAN}")
        got = row.select(secrets._outside(F.col("t"), F.col("b")).alias("o")).first().o
        assert [(s.start, s.end) for s in got] == [(a, b) for a, b in tokens if not any(c < b and a < d for c, d in base)]
