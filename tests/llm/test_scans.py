import random
import re

from hypothesis import given, settings
from hypothesis import strategies as st

from annlake.llm import pii, secrets
from annlake.llm.automaton import Automaton

KEYS = "|".join("".join(f"[{c}{c.upper()}]" if c.isalpha() else c for c in w) for w in ("password", "passwd", "secret", "token", "api_?key"))
SECRET = {"assign": re.compile(rf"""({KEYS})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""), "access": re.compile("AKIA[A-Z0-9]+"), "hex": re.compile("[0-9a-f]+")}
PERSONAL = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
FRAGMENTS = ["password", "passwd", "secret", "token", "api_key", "API_KEY", "=", ":", '"', "'", " ", "AKIA", "ABCDEFGHIJKLMNOP", "0123456789abcdef", "deadbeef", "é", ".", "==", "abcdefghijkl", "x"]
NUMBERS = ["a", "b.c", "@", ".", "com", "1", "23", "255", "256", "+", "-", " ", "4111111111111111", "4111 1111 1111 1111", "+49", "(0)", "30", "123456", "é", "192.168", "..", "%"]


def by_regex(text):
    out = []
    for i, (kind, rule) in enumerate(SECRET.items()):
        for m in rule.finditer(text):
            if len(m[2] if kind == "assign" else m[0]) >= {"assign": 12, "access": 18, "hex": 16}[kind]:
                out.append((m.start(), i, m.end(), kind))
    return [(k, s, e) for s, _, e, k in sorted(out)]


def personal(text):
    out = []
    for kind, rule in PERSONAL.items():
        for m in re.finditer(rule, text):
            digits = re.sub("[^0-9]", "", m[0])
            if kind == "email" or (kind == "ip" and all(int(x) <= 255 for x in m[0].split("."))) or (kind == "card" and 13 <= len(digits) <= 19 and pii.luhn(digits)) or (kind == "phone" and 9 <= len(digits) <= 15):
                out.append((kind, *m.span()))
    return out


@settings(max_examples=400, deadline=None)
@given(st.lists(st.sampled_from(FRAGMENTS), max_size=14))
def test_secrets_equal_regexes(parts):
    text = "".join(parts)
    assert [x for x in secrets.spans(text) if x[0] in secrets.BASE] == by_regex(text)


@settings(max_examples=400, deadline=None)
@given(st.lists(st.sampled_from(NUMBERS), max_size=14))
def test_personal_equal_regexes(parts):
    text = "".join(parts)
    assert [x[:3] for x in pii.spans(text) if x[0] in pii.BASE] == personal(text)


def test_long_runs_are_linear():
    assert pii.spans("a" * 300_000 + "1" * 300_000) == []
    assert secrets.spans("é" * 100_000 + "token=abcdefghijkl") == [("assign", 100_000, 100_018)]


def test_automaton_matches_re():
    rng = random.Random(3)
    for pattern in ("ab*c|a+", "(x|y){3}z?", "[^a]b", r"a(b|c)*\.d"):
        a, rule = Automaton([pattern], search=False), re.compile(pattern.encode())
        for _ in range(500):
            word = bytes(rng.choice(b"abcdxyz.") for _ in range(rng.randint(1, 6)))
            s = 0
            for b in word:
                s = a.table[s + b]
            assert (s >= a.accepting) == bool(rule.fullmatch(word)), (pattern, word)


def test_added_kinds_and_scores():
    assert ("pem", 0, 27) in [x for x in secrets.spans("-----BEGIN PRIVATE KEY-----")]
    found = pii.spans("Pay to IBAN DE89370400440532013000 now")
    assert [x[0] for x in found if x[0] == "iban"] == ["iban"] and found[-1][3] == 1.0
    assert secrets.redact("a token=abcdefghijkl b", secrets.spans("a token=abcdefghijkl b")) == "a [assign] b"


def test_numbers_of_any_length():
    assert pii.spans("0" * 5000 + "1.2.3.4 and 1.2.3." + "9" * 5000)[0][:3] == ("ip", 0, 5007)
    assert secrets.spans("0" * 6000)[0] == ("hex", 0, 6000)


def test_context_is_whole_words_on_both_sides():
    score = lambda t: pii.spans(t)[0][3]
    assert score("ship 10.0.0.1") == score("10.0.0.1") == 0.6 and score("IP: 10.0.0.1") == score("10.0.0.1 is our server") == 0.9
    assert score("hotel +49 30 123456") == 0.6 and score("Tel. +49 30 123456") == 0.9
    assert score("xxhost" + " " * 36 + "10.0.0.1") == 0.6  # the window cuts the word
    assert pii.spans("part 123-45-6789") == [] and [x[0] for x in pii.spans("SSN 123-45-6789")] == ["ssn"] and pii.spans("SSN 000-45-6789") == []


def test_masked_texts(spark):
    rows = [(1, "mail a@b.co or a@b.co", "k"), (2, None, "k"), (3, "", "k"), (4, "ssn 123-45-6789.", "k")]
    df = spark.createDataFrame(rows, "doc_id long, text string, spans string")
    got = {r["doc_id"]: r["text"] for r in pii.masked(df).collect()}
    assert got == {1: "mail [email] or [email]", 2: None, 3: "", 4: "ssn [ssn]."} and pii.masked(df).columns == df.columns
    assert pii.masked(df.limit(0)).count() == 0


def test_added_rules_by_prefix():
    good = {"forge": "ghp_" + "a1B2" * 9, "chat": "xoxb-" + "12345-" * 4, "payment": "sk_live_" + "aB3" * 6}
    for kind, token in good.items():
        found = secrets.spans(f"é {token}\n{token[:-8]}")
        assert (kind, 2, 2 + len(token)) in found and sum(k == kind for k, *_ in found) == 1, kind
    rng = random.Random(8)
    rules = {k: re.compile(secrets.RULES[k]) for k in good}
    for _ in range(300):
        text = "".join(rng.choice(["ghp_", "gh", "xoxb-", "xox", "sk_live_", "rk_test_", "AIza", "bearer ", "Bearer ", "abcd" * 6, "Z9", "-", "_", " ", "é"]) for _ in range(rng.randint(1, 14)))
        for kind, rule in rules.items():
            want = [(kind, *m.span()) for m in rule.finditer(text) if m.end() - m.start() >= secrets.LEAST[kind]]
            assert [x for x in secrets.spans(text) if x[0] == kind] == want, (kind, text)


def test_nulls_and_empty_tables(spark):
    df = spark.createDataFrame([(1, None, "z"), (None, "mail a@b.co", "z"), (2, "", "z")], "doc_id long, text string, spans string")
    assert sorted((r[0] is None, len(r[1])) for r in pii.find(df).collect()) == [(False, 0), (False, 0), (True, 1)]
    assert secrets.find(df.limit(0)).count() == 0
    assert [len(r[1]) for r in secrets.find(df).collect()] == [0, 0, 0]
