"""Personal data: patterns propose spans, checksums and ranges confirm them, words near by move the score.

Base kinds (email, ip, card, phone) are always reported once confirmed. Further kinds (iban, ssn, mac)
need a score of at least THRESHOLD: a proposal starts at its kind's prior, a passing checksum raises it,
and words of its kind within WINDOW characters raise it further, words of other number kinds lower it.

Defined results: a null or empty text has no span; scanning is linear in the text, also in long runs of
digits or name characters; offsets are code points with exclusive ends; spans may overlap across kinds.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from signedviews.llm.common import map_slices

BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "iban", "ssn", "mac")
WINDOW, THRESHOLD = 40, 0.6
#: A kind's score before and after its validator, and the words that speak for it.
PRIOR = {"email": 0.9, "ip": 0.7, "card": 0.8, "phone": 0.7, "iban": 0.9, "ssn": 0.3, "mac": 0.7}
CONTEXT = {
    "email": ("mail", "e-mail", "contact", "correo", "kontakt", "courriel"),
    "ip": ("ip", "address", "host", "server", "login"),
    "card": ("card", "visa", "credit", "karte", "carte", "tarjeta", "payment"),
    "phone": ("phone", "tel", "call", "mobile", "telefon", "fax", "whatsapp"),
    "iban": ("iban", "account", "bank", "konto", "compte", "cuenta"),
    "ssn": ("ssn", "social", "security", "tax"),
    "mac": ("mac", "device", "ethernet", "wifi"),
}
DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
NAME = re.compile(r"[A-Za-z0-9._%+-]")
DIGIT = re.compile(r"[0-9]")
DOTTED = re.compile(r"[0-9]++(?:\.[0-9]++)*+")
GROUPED = re.compile(r"[0-9](?:[ -]?[0-9])++")
PLUS = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
IBAN = re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])")
SSN = re.compile(r"(?<![0-9-])([0-9]{3})-([0-9]{2})-([0-9]{4})(?![0-9-])")
MAC = re.compile(r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{2}:){5}[0-9A-Fa-f]{2}(?![0-9A-Fa-f:])")


def luhn(digits: str) -> bool:
    total = 0
    for i, ch in enumerate(reversed(digits)):
        d = ord(ch) - 48
        total += d if i % 2 == 0 else (2 * d if d < 5 else 2 * d - 9)
    return total % 10 == 0


def mod97(iban: str) -> bool:
    text = iban.replace(" ", "").upper()
    return 15 <= len(text) <= 34 and int("".join(str(int(c, 36)) for c in text[4:] + text[:4])) % 97 == 1


def emails(text: str) -> list[tuple[int, int]]:
    """The name runs left from each '@' to the previous match at most; the domain follows greedily."""
    out, done, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and NAME.match(text[start - 1]):
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            out.append((start, m.end()))
            done = m.end()
        at = text.find("@", max(at + 1, done))
    return out


def addresses(text: str) -> list[tuple[int, int]]:
    out = []
    for m in DOTTED.finditer(text):
        if m[0].count(".") < 3:
            continue
        at, parts = m.start(), m[0].split(".")
        for i in range(0, len(parts) - 3, 4):
            four = parts[i : i + 4]
            end = at + sum(map(len, four)) + 3
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in four):
                out.append((at, end))
            at = end + 1
    return out


def cards(text: str) -> list[tuple[int, int]]:
    return [m.span() for m in GROUPED.finditer(text) if m.end() - m.start() >= 12 and 12 <= len(d := m[0].replace(" ", "").replace("-", "")) <= 19 and luhn(d)]


def phones(text: str) -> list[tuple[int, int]]:
    return [m.span() for m in PLUS.finditer(text) if 9 <= sum(c in "0123456789" for c in m[0]) <= 15]


def find(text: str | None) -> list[tuple[int, int, int, float]]:
    """(start, end, kind's number, score) of every reported span, by start, then kind."""
    if not text:
        return []
    spans = [(s, e, 0) for s, e in emails(text)] if "@" in text else []
    if DIGIT.search(text):
        spans += [(s, e, 1) for s, e in addresses(text)] + [(s, e, 2) for s, e in cards(text)]
        if "+" in text:
            spans += [(s, e, 3) for s, e in phones(text)]
        spans += [(*m.span(), 4) for m in IBAN.finditer(text) if mod97(m[0])]
        spans += [(*m.span(), 5) for m in SSN.finditer(text) if m[1] not in ("000", "666") and m[1] < "900" and m[2] != "00" and m[3] != "0000"]
        if ":" in text:
            spans += [(*m.span(), 6) for m in MAC.finditer(text)]
    scored = [(s, e, k, score(text, s, e, KINDS[k])) for s, e, k in sorted(spans, key=lambda x: (x[0], x[2]))]
    return [x for x in scored if x[2] < len(BASE) or x[3] >= THRESHOLD]


def score(text: str, start: int, end: int, kind: str) -> float:
    near = set(re.split(r"[^\w-]+", f"{text[max(0, start - WINDOW) : start]} {text[end : end + WINDOW]}".lower()))
    own = any(w in near for w in CONTEXT[kind])
    other = not own and any(w in near for k in CONTEXT if k != kind for w in CONTEXT[k])
    return round(min(1.0, max(0.0, PRIOR[kind] + 0.4 * own - 0.15 * other)), 3)


def redact(text: str | None, spans: list[tuple[int, int, int, float]]) -> str | None:
    """The text with each span replaced by its kind in angle brackets; of overlapping spans the first start, then the longest, names the whole."""
    if not text or not spans:
        return text
    out, at = [], 0
    merged: list[list] = []
    for s, e, k, _ in sorted(spans, key=lambda x: (x[0], -x[1])):
        if merged and s < merged[-1][1]:
            merged[-1][1] = max(merged[-1][1], e)
        else:
            merged.append([s, e, k])
    for s, e, k in merged:
        out += [text[at:s], f"<{KINDS[k].upper()}>"]
        at = e
    return "".join([*out, text[at:]])


def _joined(spans) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, e, k, *_ in spans)


def detect(docs: DataFrame) -> DataFrame:
    """doc_id, counts of the base kinds, base_sha256, spans, and scores (of the spans, joined likewise)."""
    names = [f"n_{k}" for k in BASE]

    def work(batch: pa.RecordBatch) -> pa.RecordBatch:
        found = [find(t) for t in batch.column("text").to_pylist()]
        base = [[x for x in f if x[2] < len(BASE)] for f in found]
        return pa.record_batch(
            {"doc_id": batch.column("doc_id")}
            | {n: pa.array([sum(x[2] == i for x in b) for b in base], pa.int64()) for i, n in enumerate(names)}
            | {"base_sha256": pa.array([hashlib.sha256(_joined(b).encode()).hexdigest() for b in base]), "spans": pa.array([_joined(f) for f in found]), "scores": pa.array([",".join(f"{x[3]:g}" for x in f) for f in found])}
        )

    return map_slices(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), work, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, scores string")


def redacted(docs: DataFrame) -> DataFrame:
    """`docs` with the spans of its text replaced; every other column, n_chars apart, as it was."""
    columns, kinds = docs.columns, docs.schema

    def work(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = [redact(t, find(t)) for t in batch.column("text").to_pylist()]
        return pa.record_batch([pa.array(texts, pa.string()) if c == "text" else batch.column(c) for c in columns], names=columns)

    out = map_slices(docs, work, kinds)
    return out.withColumn("n_chars", F.length("text").cast(kinds["n_chars"].dataType)) if "n_chars" in columns else out
