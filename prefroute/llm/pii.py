"""Personal data by anchor expansion.

An Aho-Corasick automaton over a fixed list of cues runs once over a text. Cues are the at-sign, a dot between
digits, pairs of digits (bare, or around one blank or hyphen), a plus before a digit, URL schemes and account
words. Each hit is expanded to the left and right by a small deterministic parser that knows the grammar of its
kind and validates the result. Per kind, spans are found from left to right and never overlap.

Kinds: email, ip, card, phone (the base), then login (a URL with user and password), iban (mod 97) and ssn
(a US number after its cue). Null text: no spans. Null doc_id: kept as null. Repeated rows: one result row each.
"""

from __future__ import annotations

import hashlib
from itertools import product

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from .common import extended, map_arrow, struct

BASE_KINDS = ("email", "ip", "card", "phone")
MORE_KINDS = ("login", "iban", "ssn")
KINDS = BASE_KINDS + MORE_KINDS

DIGITS = frozenset("0123456789")
_UPPER = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZ")
_ALNUM = frozenset("abcdefghijklmnopqrstuvwxyz") | _UPPER | DIGITS
_LOCAL = _ALNUM | frozenset("._%+-")
_HOST = _ALNUM | frozenset("-")
_PHONE = DIGITS | frozenset(" ().-")
_USERINFO = _ALNUM | frozenset("._~!$&'*+,;=%-:")
# fixed values: URL schemes and account words
SCHEMES = ("http://", "https://", "ftp://", "ssh://", "postgres://", "mysql://")
ACCOUNT_WORDS = ("iban", "ssn", "social security")


def build_automaton():
    import ahocorasick

    cues: dict[str, set[str]] = {}

    def cue(word: str, kind: str) -> None:
        cues.setdefault(word, set()).add(kind)

    cue("@", "email")
    for a, b in product("0123456789", repeat=2):
        cue(f"{a}.{b}", "ip")
        for sep in ("", " ", "-"):
            cue(f"{a}{sep}{b}", "card")
    for a in "0123456789":
        cue(f"+{a}", "phone")
    for scheme in SCHEMES:
        cue(scheme, "login")
    for word in ACCOUNT_WORDS:
        for form in {word, word.upper(), word.title()}:
            cue(form, "iban" if word == "iban" else "ssn")
    automaton = ahocorasick.Automaton()
    for word, kinds in cues.items():
        automaton.add_word(word, (len(word), tuple(sorted(kinds))))
    automaton.make_automaton()
    return automaton


def _run(text: str, at: int, stop: int, allowed: frozenset) -> int:
    while at < stop and text[at] in allowed:
        at += 1
    return at


def _run_back(text: str, at: int, floor: int, allowed: frozenset) -> int:
    while at > floor and text[at - 1] in allowed:
        at -= 1
    return at


def _dotted(text: str, at: int, stop: int, allowed: frozenset, most: int | None) -> tuple[int, int]:
    """Parse up to `most` groups of a dot and allowed characters; returns the end and the number of groups."""
    groups = 0
    while (most is None or groups < most) and at < stop and text[at] == ".":
        end = _run(text, at + 1, stop, allowed)
        if end == at + 1:
            break
        at, groups = end, groups + 1
    return at, groups


def email_at(text, at, floor):
    start, stop = _run_back(text, at, floor, _LOCAL), len(text)
    host = _run(text, at + 1, stop, _HOST)
    if start == at or host == at + 1:
        return None
    end, groups = _dotted(text, host, stop, _HOST, None)
    return (start, end, True) if groups else None


def ip_at(text, at, floor):
    start, stop = _run_back(text, at + 1, floor, DIGITS), len(text)
    if start > at:
        return None
    end, groups = _dotted(text, at + 1, stop, DIGITS, 3)
    if groups < 3:
        return None
    parts = [p.lstrip("0") or "0" for p in text[start:end].split(".")]
    return start, end, all(len(p) <= 3 and int(p) <= 255 for p in parts)


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def card_at(text, at, floor):
    end, stop = at + 1, len(text)
    while True:
        if end < stop and text[end] in DIGITS:
            end += 1
        elif end + 1 < stop and text[end] in " -" and text[end + 1] in DIGITS:
            end += 2
        else:
            break
    if at < floor:
        return None
    digits = text[at:end].replace(" ", "").replace("-", "") if end - at <= 40 else ""
    return at, end, 16 <= len(digits) <= 19 and luhn(digits)


def phone_at(text, at, floor):
    end = _run(text, at + 2, len(text), _PHONE)
    while end > at + 2 and text[end - 1] not in DIGITS:
        end -= 1
    if at < floor or end < at + 4:
        return None
    return at, end, 8 <= sum(c in DIGITS for c in text[at:end]) <= 15


def login_at(text, at, floor, width):
    user = at + width
    end = _run(text, user, len(text), _USERINFO)
    if at < floor or end >= len(text) or text[end] != "@" or not 0 < text[user:end].find(":") < end - user - 1:
        return None
    host = _run(text, end + 1, len(text), _HOST | {"."})
    return (at, host, True) if host > end + 1 else None


def iban_at(text, at, floor, width):
    start = at + width
    start = _run(text, start, min(start + 3, len(text)), frozenset(" :="))
    end, letters = start, []
    while end < len(text) and len(letters) < 34 and (text[end] in _UPPER or text[end] in DIGITS or (text[end] == " " and end + 1 < len(text) and (text[end + 1] in _UPPER or text[end + 1] in DIGITS))):
        if text[end] != " ":
            letters.append(text[end])
        end += 1
    code = "".join(letters)
    if start < floor or not 15 <= len(code) <= 34 or not (code[0] in _UPPER and code[1] in _UPPER and code[2] in DIGITS and code[3] in DIGITS):
        return None
    return start, end, int("".join(str(int(c, 36)) for c in code[4:] + code[:4])) % 97 == 1


def ssn_at(text, at, floor, width):
    start = at + width
    start = _run(text, start, min(start + 3, len(text)), frozenset(" :=#"))
    s = text[start : start + 12]
    if start < floor or len(s) < 11 or s[3] != "-" or s[6] != "-" or len(s) > 11 and s[11] in DIGITS or not all(c in DIGITS for c in s[:3] + s[4:6] + s[7:11]):
        return None
    return start, start + 11, s[:3] not in ("000", "666") and s[0] != "9" and s[4:6] != "00" and s[7:11] != "0000"


def find_spans(text: str, automaton) -> dict[str, list[tuple[int, int]]]:
    """Valid spans by kind, in order. A match that fails its check still takes its place, so no retry starts inside it."""
    found: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
    done = dict.fromkeys(KINDS, 0)
    for last, (width, kinds) in automaton.iter(text):
        at = last - width + 1
        for kind in kinds:
            floor = done[kind]
            if kind == "email":
                got = email_at(text, at, floor)
            elif kind == "ip":
                got = ip_at(text, at, floor) if at + 1 >= floor else None
            elif kind == "card":
                got = card_at(text, at, floor) if at >= floor else None
            elif kind == "phone":
                got = phone_at(text, at, floor)
            elif kind == "login":
                got = login_at(text, at, floor, width)
            elif kind == "iban":
                got = iban_at(text, at, floor, width)
            else:
                got = ssn_at(text, at, floor, width)
            if got:
                done[kind] = got[1]
                if got[2]:
                    found[kind].append(got[:2])
    return found


def pii_spans(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns of `keep`, and `spans`: an array of (kind, start, end), by kind and start, in code points."""
    schema = extended(docs.select(*keep).schema, "spans", "array<struct<kind:string,start:bigint,end:bigint>>")
    n = len(keep)

    def step(batches):
        automaton = build_automaton()
        for batch in batches:
            spans = []
            for value in batch.column(n).to_pylist():
                hits = find_spans(value, automaton) if value else {}
                spans.append([{"kind": k, "start": s, "end": e} for k in KINDS for s, e in hits.get(k, ())])
            yield {c: batch.column(i) for i, c in enumerate(keep)} | {"spans": spans}

    return map_arrow(docs.select(*keep, text), schema, step)


def redact(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The texts with each span replaced by its kind in angle brackets; of overlapping spans, the leftmost and then longest wins."""
    schema = docs.select(*keep, text).schema
    n = len(keep)

    def step(batches):
        automaton = build_automaton()
        for batch in batches:
            out = []
            for value in batch.column(n).to_pylist():
                if value:
                    hits = find_spans(value, automaton)
                    pieces, at = [], 0
                    for s, e, k in sorted(((s, e, k) for k in KINDS for s, e in hits[k]), key=lambda x: (x[0], -x[1])):
                        if s >= at:
                            pieces += [value[at:s], f"<{k}>"]
                            at = e
                    value = "".join([*pieces, value[at:]])
                out.append(value)
            yield {c: batch.column(i) for i, c in enumerate(keep)} | {text: out}

    return map_arrow(docs.select(*keep, text), schema, step)


def digest(docs: DataFrame) -> DataFrame:
    """Per document the counts of the base kinds, a hash over the base spans, and all spans as text."""
    schema = struct(doc_id="bigint", n_email="bigint", n_ip="bigint", n_card="bigint", n_phone="bigint", base_sha256="string", spans="string")

    def step(batches):
        for batch in batches:
            rows = batch.column(1).to_pylist()
            out = {k: [] for k in ("n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans")}
            for spans in rows:
                told = [(x["kind"], f"{x['kind']}:{x['start']}:{x['end']}") for x in spans]
                for k in BASE_KINDS:
                    out[f"n_{k}"].append(sum(x[0] == k for x in told))
                out["base_sha256"].append(hashlib.sha256(",".join(s for k, s in told if k in BASE_KINDS).encode()).hexdigest())
                out["spans"].append(",".join(s for _, s in told))
            yield {"doc_id": pc.cast(batch.column(0), pa.int64())} | out

    return map_arrow(pii_spans(docs), schema, step)
