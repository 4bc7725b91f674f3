"""Secret scan: one pass of a combined deterministic automaton over each text's UTF-8 bytes.

All rules are compiled to one minimal automaton (see automaton.py). The scan notes where a rule stops accepting: the
end of a candidate. A mirrored automaton of that rule walks back from there, no further than the rule's previous
match, to the leftmost start. Rules are such that a match from a given start has one longest end, so this gives the
leftmost non-overlapping matches; each kind's validator then drops failing ones.

Kinds: assign, access and hex are the base ones; jwt (three-part tokens), pem (private key headers), tokens of code forges,
chats and payment services by their prefixes are added.
Offsets are code points, ends exclusive.

Defined results: a null or empty text has no spans; repeated rows are scanned each; very long texts need memory in
proportion to one text; empty tables give no rows; further columns are ignored.
"""

from __future__ import annotations

import re
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .automaton import Automaton


def _either_case(word: str) -> str:
    return "".join(f"[{c.lower()}{c.upper()}]" if c.isalpha() else c for c in word)


#: The rules by kind, in the order in which kinds are listed.
KEYWORDS = ("password", "passwd", "secret", "token", "api_?key")
RULES = {
    "assign": f"({'|'.join(map(_either_case, KEYWORDS))})" + r"""["']?\x20*[:=]\x20*["']?[A-Za-z0-9+/_.=\-]+""",
    "access": "AKIA[A-Z0-9]+",
    "hex": "[0-9a-f]{6}[0-9a-f]*",
    "jwt": r"eyJ[A-Za-z0-9_.\-]+",
    "pem": r"-----BEGIN\x20[A-Z\x20]*PRIVATE\x20KEY-----",
    "forge": "gh[opsru]_[A-Za-z0-9]+",
    "chat": r"xox[abprs]\-[A-Za-z0-9\-]+",
    "payment": "[rs]k_(live|test)_[A-Za-z0-9]+",
}
LEAST = {"access": 18, "hex": 16, "pem": 0, "forge": 40, "chat": 24, "payment": 24}
BASE = ("assign", "access", "hex")
_VALUE = re.compile(rb"""[A-Za-z_]+["']? *[:=] *["']?([A-Za-z0-9+/_.=-]+)\Z""")

_JWT = re.compile(rb"eyJ[\w-]+\.[\w-]+\.[\w-]+\.?\Z")


def _valid(kind: str, found: bytes) -> bool:
    if kind == "assign":
        m = _VALUE.match(found)
        return bool(m) and len(m[1]) >= 12
    if kind == "jwt":
        return len(found) >= 40 and bool(_JWT.match(found))
    return len(found) >= LEAST[kind]


@lru_cache(1)
def automata():
    rules = list(RULES.values())
    return Automaton(rules), [Automaton([r], search=False, backwards=True) for r in rules]


def scan(data: bytes) -> list[tuple[int, int, int]]:
    """All matches (start, rule, end) in bytes, before validation."""
    forward, back = automata()
    table, accepting, accepts = forward.table, forward.accepting, forward.accepts
    open_at: dict[int, int] = {}
    ends: list[tuple[int, int]] = []
    state = 0
    i = 0
    live: frozenset[int] = frozenset()
    for byte in data:
        state = table[state + byte]
        i += 1
        if state >= accepting:
            now = accepts[state >> 8]
            if live - now:
                ends += [(i - 1, r) for r in live - now]
            live = now
        elif live:
            ends += [(i - 1, r) for r in live]
            live = frozenset()
    ends += [(i, r) for r in live]
    out = []
    for end, rule in sorted(ends):
        b, floor = back[rule], open_at.get(rule, 0)
        t, acc, dead, s, best = b.table, b.accepting, b.dead, 0, -1
        for j in range(end - 1, floor - 1, -1):
            s = t[s + data[j]]
            if s == dead:
                break
            if s >= acc:
                best = j
        if best >= 0:
            out.append((best, rule, end))
            open_at[rule] = end
    return out


def spans(text: str | None) -> list[tuple[str, int, int]]:
    """Validated (kind, start, end) in code points, by start and then kind."""
    if not text:
        return []
    data = text.encode("utf-8", "surrogatepass")
    kinds = list(RULES)
    good = sorted((s, r, e) for s, r, e in scan(data) if _valid(kinds[r], data[s:e]))
    if len(data) != len(text):
        at = {x: 0 for s, _, e in good for x in (s, e)}
        last = chars = 0
        for x in sorted(at):
            chars += sum((b & 0xC0) != 0x80 for b in data[last:x])
            at[x], last = chars, x
        good = [(at[s], r, at[e]) for s, r, e in good]
    return [(kinds[r], s, e) for s, r, e in good]


SCHEMA = "spans array<struct<kind string, start bigint, end bigint>>"


def _run(batches):
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
    for batch in batches:
        found = [[{"kind": k, "start": s, "end": e} for k, s, e in spans(x.as_py())] for x in batch.column(batch.num_columns - 1)]
        yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(found, kind)], [*batch.schema.names[:-1], "spans"])


def find(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, spans for every row."""
    rows = docs.select(F.col(key), F.col(text).cast("string").alias("text"))
    return rows.mapInArrow(_run, f"`{key}` {rows.schema[key].dataType.simpleString()}, {SCHEMA}")


def redact(text: str, found: list[tuple[str, int, int]]) -> str:
    """The text with each span replaced by its kind in brackets; spans inside an earlier one go with it."""
    out, at = [], 0
    for kind, s, e in sorted(found, key=lambda x: (x[1], -x[2])):
        if s >= at:
            out += [text[at:s], f"[{kind}]"]
        at = max(at, e)
    return "".join(out) + text[at:]


def joined(spans_col, kinds: tuple[str, ...] | None = None):
    chosen = F.filter(spans_col, lambda s: s["kind"].isin(*kinds)) if kinds else F.col(spans_col)
    return F.array_join(F.transform(chosen, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def count_of(spans_col: str, kind: str):
    return F.size(F.filter(spans_col, lambda s: s["kind"] == kind)).cast("long")


def op7_secrets(spark, sf_dir: str) -> DataFrame:
    found = find(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", *[count_of("spans", k).alias(f"n_{k}") for k in BASE], F.sha2(joined("spans", BASE), 256).alias("base_sha256"), joined("spans").alias("spans"))
