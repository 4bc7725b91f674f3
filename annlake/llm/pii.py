"""Personal data: regular expressions propose, validators confirm, nearby words adjust the score.

Kinds: email, ip, card and phone are the base ones; iban (mod-97) and ssn (a number of three, two and four digits,
which means little by itself) are added. A span's score starts at its kind's prior, rises if a context word of its kind stands
as a whole word within ``WINDOW`` characters before or after it, and is capped at 1. Spans of added kinds with a score under
``LEAST`` are dropped; base ones stay. Offsets are code points, ends exclusive. Proposals are leftmost non-overlapping per
kind; failing ones are dropped without a retry. :func:`masked` replaces the spans of at least a given score in the texts.

Defined results: a null or empty text has no spans; repeated rows are scanned each; very long texts take time in
proportion to their length (no pattern retries inside a run); empty tables give no rows; further columns are ignored.
"""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .secrets import count_of, joined

BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "iban", "ssn")
WINDOW, LEAST = 40, 0.5
#: Prior scores and context words by kind.
PRIOR = {"email": 0.9, "ip": 0.6, "card": 0.7, "phone": 0.6, "iban": 0.9, "ssn": 0.3}
CONTEXT = {
    "email": frozenset("mail email contact write address".split()),
    "ip": frozenset("ip ipv4 address host hosts server login network".split()),
    "card": frozenset("card cards visa mastercard credit debit pay payment karte tarjeta carte".split()),
    "phone": frozenset("phone phones telephone call tel mobile fax telefon teléfono téléphone".split()),
    "iban": frozenset("iban bank account konto cuenta compte".split()),
    "ssn": frozenset("ssn social security".split()),
}
_WORD = re.compile(r"[^\W_]+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_HOST = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# A run of digits that fails from its start fails from its middle too, so a match may begin at a run's start only.
_IP = re.compile(r"(?<![0-9])[0-9]++\.([0-9]++)\.([0-9]++)\.([0-9]++)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE_RUN = re.compile(r"\+([0-9][\x20().0-9-]+)")
_IBAN = re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?(?![A-Za-z0-9])")

_SSN = re.compile(r"(?<![0-9-])([0-9]{3})-([0-9]{2})-([0-9]{4})(?![0-9-])")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def mod97(iban: str) -> bool:
    s = iban.replace(" ", "")
    return int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


def _emails(text: str):
    floor, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > floor and text[start - 1] in _LOCAL:
            start -= 1
        m = _HOST.match(text, at) if start < at else None
        if m:
            floor = m.end()
            yield start, floor
        at = text.find("@", max(at + 1, floor))


def _ips(text: str):
    for m in _IP.finditer(text):
        parts = m[0].split(".")
        if all(len(p) < 4 and int(p or "0") <= 255 for p in (p.lstrip("0") for p in parts)):
            yield m.span()


def _cards(text: str):
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 13 <= len(digits) <= 19 and luhn(digits):
            yield m.span()


def _phones(text: str):
    for m in _PHONE_RUN.finditer(text):
        run = m[1].rstrip(" ().-")
        if len(run) >= 3 and 9 <= sum(c.isdigit() for c in run) <= 15:  # a digit, at least one more character, a digit
            yield m.start(), m.start() + 1 + len(run)


def _ibans(text: str):
    for m in _IBAN.finditer(text):
        if mod97(m[0]):
            yield m.span()


def _ssns(text: str):
    for m in _SSN.finditer(text):
        if m[1] not in ("000", "666") and m[1] < "900" and m[2] != "00" and m[3] != "0000":
            yield m.span()


_FINDERS = {"email": _emails, "ip": _ips, "card": _cards, "phone": _phones, "iban": _ibans, "ssn": _ssns}


def spans(text: str | None) -> list[tuple[str, int, int, float]]:
    """(kind, start, end, score) by kind as listed, then start."""
    out = []
    for kind in KINDS if text else ():
        for s, e in _FINDERS[kind](text):
            score = round(min(1.0, PRIOR[kind] + 0.3 * _near(text, s, e, kind)), 2)
            if kind in BASE or score >= LEAST:
                out.append((kind, s, e, score))
    return out


def _near(text: str, s: int, e: int, kind: str) -> bool:
    """Whether a whole context word lies in the ``WINDOW`` characters on either side (one that the window cuts doesn't count)."""
    a, b = max(0, s - WINDOW), min(len(text), e + WINDOW)
    for lo, hi in ((a, s), (e, b)):
        for m in _WORD.finditer(text, lo, hi):
            cut = (m.start() == lo == a > 0 and _WORD.match(text[lo - 1])) or (m.end() == hi == b < len(text) and _WORD.match(text[hi]))
            if not cut and m[0].lower() in CONTEXT[kind]:
                return True
    return False


def mask(text: str | None, found: list[tuple[str, int, int, float]], least: float = LEAST) -> str:
    """``text`` with the spans of at least that score replaced by their kinds; of overlapping spans the first, longest one."""
    out, at = [], 0
    for kind, s, e, score in sorted(found, key=lambda x: (x[1], -x[2])):
        if score >= least and s >= at:
            out += [(text or "")[at:s], f"[{kind}]"]
            at = e
    return "".join(out) + (text or "")[at:]


def _run(batches):
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("score", pa.float64())]))
    for batch in batches:
        found = [[{"kind": k, "start": s, "end": e, "score": c} for k, s, e, c in spans(x.as_py())] for x in batch.column(1)]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, kind)], [batch.schema.names[0], "spans"])


def find(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, spans (kind, start, end, score) for every row."""
    rows = docs.select(F.col(key), F.col(text).cast("string").alias("text"))
    return rows.mapInArrow(_run, f"`{key}` {rows.schema[key].dataType.simpleString()}, spans array<struct<kind string, start bigint, end bigint, score double>>")


def _mask(text: int, least: float):
    def run(batches):
        for batch in batches:
            new = pa.array([None if x is None else mask(x, spans(x), least) for x in batch.column(text).to_pylist()], pa.string())
            yield batch.set_column(text, batch.schema.field(text).with_type(pa.string()), new)

    return run


def masked(docs: DataFrame, least: float = LEAST, text: str = "text") -> DataFrame:
    """``docs`` with the spans of at least that score replaced in ``text``. A null text stays null."""
    docs = docs.withColumn(text, F.col(text).cast("string"))
    return docs.mapInArrow(_mask(docs.columns.index(text), least), docs.schema)


def op9_pii(spark, sf_dir: str) -> DataFrame:
    found = find(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    scores = F.transform("spans", lambda s: s["score"])
    return found.select("doc_id", *[count_of("spans", k).alias(f"n_{k}") for k in BASE], F.sha2(joined("spans", BASE), 256).alias("base_sha256"), joined("spans").alias("spans"), scores.alias("scores"))
