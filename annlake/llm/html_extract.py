"""Main text of web pages by wrapper induction.

A page is parsed to a tree whose runs of alike siblings are folded (rows of a list, paragraphs of an article), so pages
of one template share a small form. Per host, forms are counted and the commonest is the reference; every other form of
the host is aligned with it by simple tree matching, so that its nodes get the reference's names. Then each node of the
host is judged by what it holds on all of the host's pages, menus, notices and footers like everything else. A page's
body is its node with the longest text, and the node's surrounding slot is the article or main element around the body,
or the body's parent. A text is evidence for a template if it stands in one node on pages of different bodies (copies of
an article, whatever their menus, are no evidence). A node outside the slot is a template node if at least ``LOOSE`` of its
pages hold such texts (a menu or an advert may rotate among some); one inside the slot, and prose anywhere (headings,
paragraphs), only if one text stands on ``STRICT`` of the host's pages: a heading that some pages share stays. What lies in a
template node goes; the other nodes are varying slots, and content.

Element and class names decide only what the wrapper leaves open (hosts of few pages, and slots that vary without being
the article, like reader comments): scripts, styles, forms, navigation, page headers and footers, asides, and elements
whose class or id names an advert, a notice, a comment section and the like go; in a page with an article or main element,
so does what lies outside. ``n_template`` and ``n_named`` count the blocks that each way has dropped.

All statistics combine on the map side or are keyed by host, node and text, so a host may hold any share of the pages.
Trees are walked with explicit stacks; nodes are numbered, not named by paths, so depth costs nothing.

Defined results: a null or empty page has an empty text; a page that is cut off ends where it is cut (an unfinished
tag or comment is dropped); text outside any element counts as a block; a null url is a host of its own; repeated rows
are extracted each; empty tables give no rows; further columns are ignored. Entities are decoded once, white space
(Unicode's) inside a block becomes one blank, blocks are trimmed and joined by one blank.
"""

from __future__ import annotations

import hashlib
import html as entities
import re
from bisect import bisect_left
from collections import Counter
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table

LOOSE, STRICT, LEAST_PAGES = 0.3, 0.9, 3
#: Element names by role.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe template svg".split())
INLINE = frozenset("a abbr b bdi bdo big cite code data dfn em font i kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split())
NEVER = frozenset("head script style noscript iframe template svg nav footer aside form button select option textarea input dialog menu".split())
ROOTS = frozenset(("article", "main"))
PROSE = frozenset("h1 h2 h3 h4 h5 h6 p blockquote pre".split())
#: Words in class, id or role that name what isn't the article.
NAMES = frozenset("ad ads advert adverts advertisement banner breadcrumb breadcrumbs comment comments consent cookie cookies disclaimer disqus footer header masthead menu modal nav navbar navigation newsletter notice notices popup promo promoted related reply replies respond responses share sharing sidebar skip social sponsor sponsored subscribe toolbar widget complementary contentinfo search alert".split())
INNER = NAMES - {"header"}
#: Of these, what bars an article or main element itself.
IN_ROOT = frozenset("ad ads advert comment comments promo related replies reply sponsored".split())
_TAG = re.compile(r"<(?:(/?)([A-Za-z][A-Za-z0-9:-]*+)([^>\"']*+(?:(?:\"[^\"]*+\"|'[^']*+')[^>\"']*+)*+)(?:>|\Z)|!--.*?(?:-->|\Z)|[!?][^>]*+(?:>|\Z)|/?\Z)", re.S)
_RAW_END = {t: re.compile(rf"</{t}\b[^>]*(?:>|\Z)", re.I) for t in RAW}
_ATTR = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_WORD = re.compile(r"[A-Za-z]+")
#: An open p, li, td ... ends when one of these begins.
_CLOSES = {"p": frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split()), "li": frozenset(("li",)), "dt": frozenset(("dt", "dd")), "dd": frozenset(("dt", "dd")), "tr": frozenset(("tr",)), "td": frozenset(("td", "th", "tr")), "th": frozenset(("td", "th", "tr")), "option": frozenset(("option",))}


class Node:
    __slots__ = ("tag", "mark", "kids", "slot")

    def __init__(self, tag: str, mark: str):
        self.tag, self.mark, self.kids, self.slot = tag, mark, [], None

    @property
    def name(self) -> str:
        return f"{self.tag}.{self.mark}" if self.mark else self.tag


def parse(page: str) -> Node:
    """The block tree; kids are nodes and (text) strings. Inline elements are left out: their text is their block's."""
    root = Node("html", "")
    stack, unclosed = [root], Counter()
    at = 0
    find = _TAG.search
    while m := find(page, at):
        begin = m.start()
        if begin > at:
            stack[-1].kids.append(page[at:begin])
        at = m.end()
        closing, tag, rest = m.groups()
        if not tag:
            continue
        tag = tag.lower()
        if closing:
            while unclosed[tag]:
                last = stack.pop().tag
                unclosed[last] -= 1
                if last == tag:
                    break
            continue
        if tag in RAW:  # what is inside isn't markup: on to its end tag
            if not rest.endswith("/"):
                close = _RAW_END[tag].search(page, at)
                at = close.end() if close else len(page)
            continue
        if tag == "br":
            stack[-1].kids.append("\n")
        if tag in VOID or tag in ("html", "body"):
            continue
        names = ""
        if rest and "=" in rest:
            found = sorted({w.lower() for a in _ATTR.finditer(rest) for w in _WORD.findall(a[2] or a[3] or a[4] or "")})
            names = ".".join(found)
        if tag in INLINE and not (names and NAMES & set(names.split("."))):
            continue
        while len(stack) > 1 and tag in _CLOSES.get(stack[-1].tag, ()):
            unclosed[stack.pop().tag] -= 1
        node = Node(tag, names)
        stack[-1].kids.append(node)
        stack.append(node)
        unclosed[tag] += 1
    if at < len(page):
        stack[-1].kids.append(page[at:])
    return root


class Slot:
    """A node of a folded tree: all alike neighbours of a page, with their kids merged."""

    __slots__ = ("name", "up", "kids", "places", "members", "number", "end")

    def __init__(self, name: str, up: Slot | None):
        self.name, self.up, self.kids, self.places, self.members, self.number, self.end = name, up, [], {}, [], 0, 0


def fold(root: Node) -> list[Slot]:
    """The slots of a page in document order, numbered; every node gets its ``slot``. Neighbours of one tag and mark
    share a slot, and their kids are merged in order: a list is one row, an article's text one paragraph."""
    top = Slot(root.name, None)
    top.members.append(root)
    todo, out = [top], []
    while todo:  # a slot's kids come after it, before its later neighbours
        slot = todo.pop()
        slot.number = len(out)
        out.append(slot)
        for node in slot.members:
            node.slot = slot
            at, last = -1, None
            for kid in node.kids:
                if isinstance(kid, str):
                    continue
                name = kid.name
                if name != last:
                    places = slot.places.setdefault(name, [])
                    i = bisect_left(places, at + 1)
                    if i == len(places):
                        places.append(len(slot.kids))
                        slot.kids.append(Slot(name, slot))
                    at, last = places[i], name
                slot.kids[at].members.append(kid)
        todo += reversed(slot.kids)
    for slot in reversed(out):
        slot.end = slot.kids[-1].end if slot.kids else slot.number + 1
    return out


def form_of(slots: list[Slot]) -> str:
    """Linear text of a folded tree: a line per slot, depth changes as (closing) marks."""
    out: list[str] = []
    open_: list[Slot] = []
    for slot in slots:
        while open_ and open_[-1] is not slot.up:
            open_.pop()
            out.append(")")
        out.append(slot.name)
        open_.append(slot)
    return "\n".join(out)


class Form:
    """A folded tree read from its text: names, kids and ends (one past the last number below) by number."""

    def __init__(self, text: str):
        self.names, self.kids, self.ends = [], [], []
        open_: list[int] = []
        for line in text.split("\n"):
            if line == ")":
                self.ends[open_.pop()] = len(self.names)
                continue
            if open_:
                self.kids[open_[-1]].append(len(self.names))
            open_.append(len(self.names))
            self.names.append(line)
            self.kids.append([])
            self.ends.append(0)
        for i in open_:
            self.ends[i] = len(self.names)


@lru_cache(64)
def _form(text: str) -> Form:
    return Form(text)


def _pairs(a: list, b: list, weight) -> list[tuple]:
    """The heaviest order-preserving pairing of two lists."""
    score = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a, 1):
        row, above = score[i], score[i - 1]
        for j, y in enumerate(b, 1):
            row[j] = max(above[j], row[j - 1], above[j - 1] + weight(x, y))
    out, i, j = [], len(a), len(b)
    while i and j:
        w = weight(a[i - 1], b[j - 1])
        if w and score[i][j] == score[i - 1][j - 1] + w:
            out.append((a[i - 1], b[j - 1]))
            i, j = i - 1, j - 1
        elif score[i][j] == score[i - 1][j]:
            i -= 1
        else:
            j -= 1
    return out


def align(form: str, reference: str) -> dict[int, int]:
    """Simple tree matching: the largest order-preserving map of nodes with equal names whose parents are mapped."""
    one, two = _form(form), _form(reference)
    if form == reference:
        return {i: i for i in range(len(one.names))}
    size: dict[tuple[int, int], int] = {}
    kept: dict[tuple[int, int], list] = {}
    like = lambda x, y: size.get((x, y), 0)
    todo = [(0, 0, False)]
    while todo:  # kids before parents
        x, y, ready = todo.pop()
        if one.names[x] != two.names[y]:
            continue
        if not ready:
            todo.append((x, y, True))
            by_name: dict[str, list[int]] = {}
            for v in two.kids[y]:
                by_name.setdefault(two.names[v], []).append(v)
            todo += [(u, v, False) for u in one.kids[x] for v in by_name.get(one.names[u], ())]
        elif (x, y) not in size:
            kept[x, y] = _pairs(one.kids[x], two.kids[y], like)
            size[x, y] = 1 + sum(size[p] for p in kept[x, y])
    out, walk = {}, [(0, 0)] if (0, 0) in size else []
    while walk:
        x, y = walk.pop()
        out[x] = y
        walk += kept[x, y]
    return out


def barred(node: Node, in_root: bool) -> bool:
    if node.tag in NEVER or (node.tag == "header" and not in_root):
        return True
    names = IN_ROOT if node.tag in ROOTS else INNER if in_root else NAMES
    return bool(node.mark) and not names.isdisjoint(node.mark.split("."))


def blocks(root: Node) -> list[tuple[Slot, str, bool]]:
    """(slot, text, whether names bar it) of the page's blocks, in page order."""
    out: list[tuple[Slot, str, bool, bool]] = []
    held: list[str] = []
    rooted = False

    def end(node: Node, inside: bool, out_of: bool):
        text = "".join(held)
        held.clear()
        text = " ".join((entities.unescape(text) if "&" in text else text).split())
        if text:
            out.append((node.slot, text, inside, out_of))

    stack = [(root, iter(root.kids), False, False)]
    while stack:
        node, kids, inside, out_of = stack[-1]
        for kid in kids:
            if isinstance(kid, str):
                held.append(kid)
                continue
            if held:
                end(node, inside, out_of)
            gone = out_of or barred(kid, inside)
            rooted = rooted or (kid.tag in ROOTS and not gone)
            stack.append((kid, iter(kid.kids), inside or kid.tag in ROOTS, gone))
            break
        else:
            if held:
                end(node, inside, out_of)
            stack.pop()
    return [(slot, text, out_of or (rooted and not inside)) for slot, text, inside, out_of in out]


def host_of(url: str | None) -> str:
    m = re.match(r"[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", url or "")
    return m[1].lower() if m else ""


def _digest(text: str) -> int:
    return int.from_bytes(hashlib.blake2b(text.encode("utf-8", "replace"), digest_size=8).digest(), "little")


def _signed(x: int) -> int:
    return (x & (2**64 - 1)) - (1 << 64 if x & (1 << 63) else 0)


def nodes_of(root: Node, slots: list[Slot]) -> list[tuple[int, int, int, bool]]:
    """(number, digest of all text below, digest of the page's body, whether strict) of the slots that don't hold the body and
    hold another text than the slot above."""
    own, mass = [0] * len(slots), [0] * len(slots)
    for slot, text, _ in blocks(root):
        own[slot.number] += _digest(text)
        mass[slot.number] += len(text)
    if not any(mass):
        return []
    body = max(range(len(slots)), key=lambda i: (mass[i], -i))
    whole = own[:]
    for slot in reversed(slots[1:]):
        whole[slot.up.number] += whole[slot.number]
    around = slots[body].up or slots[body]
    above, at = set(), slots[body]
    while at:
        above.add(at.number)
        around = at if at.name.split(".")[0] in ROOTS else around
        at = at.up
    out = []
    for slot in slots[1:]:
        i = slot.number
        if whole[i] and i not in above and whole[i] != whole[slot.up.number]:
            strict = around.number <= i < around.end and around.up is not None or slot.name.split(".")[0] in PROSE
            out.append((i, _signed(whole[i]), _signed(own[body]), strict))
    return out


_SEEN = "host string, form bigint, number int, value bigint, body bigint, strict boolean, n bigint, text string"


def _profile(batches):
    """Rows of a page's nodes, and of its form (number -1); those of a batch are combined."""
    for batch in batches:
        seen: Counter = Counter()
        forms: dict[int, str] = {}
        for url, page in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            root = parse(page or "")
            slots = fold(root)
            text, host = form_of(slots), host_of(url)
            form = _signed(_digest(text))
            forms[form] = text
            seen[host, form, -1, 0, 0, False] += 1
            seen.update((host, form, *x) for x in nodes_of(root, slots))
        keys = list(seen)
        columns = [pa.array(x, t) for x, t in zip(zip(*keys) if keys else [[]] * 6, (pa.string(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.bool_()))]
        yield pa.RecordBatch.from_arrays([*columns, pa.array([seen[k] for k in keys], pa.int64()), pa.array([forms[k[1]] if k[2] < 0 else None for k in keys], pa.string())], [x.split()[0] for x in _SEEN.split(", ")])


def _aligned(batches):
    for batch in batches:
        host, form, text, reference = (batch.column(i).to_pylist() for i in range(4))
        rows: list[tuple] = []
        for h, f, t, r in zip(host, form, text, reference, strict=True):
            known, ends = align(t, r), _form(t).ends
            rows += [(h, f, i, f"{known[i]}" if i in known else f"{f} {i}", ends[i]) for i in range(len(ends))]
        columns = zip(*rows) if rows else [[]] * 5
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(columns, (pa.string(), pa.int64(), pa.int32(), pa.string(), pa.int32()))], ["host", "form", "number", "node", "end"])


def wrappers(pages: DataFrame) -> DataFrame:
    """host, form, template: the (first, end) numbers of what lies in template nodes, for every form of the host."""
    rows = pages.select(F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html")).mapInArrow(_profile, _SEEN)
    # Pages of one node, text and body are one row.
    seen = table(rows.groupBy("host", "form", "number", "value", "body").agg(F.sum("n").alias("n"), F.max("strict").alias("strict"), F.first("text", ignorenulls=True).alias("text")), "nodes")
    forms = seen.where("number < 0").select("host", "form", "text", "n")
    reference = forms.groupBy("host").agg(F.max_by("text", F.struct("n", "form")).alias("reference"))
    names = forms.join(reference, "host").select("host", "form", "text", "reference").mapInArrow(_aligned, "host string, form bigint, number int, node string, end int")
    names = table(names, "names")
    held = seen.where("number >= 0").join(names, ["host", "form", "number"]).groupBy("host", "node", "value").agg(F.sum("n").alias("n"), F.min("body").alias("low"), F.max("body").alias("high"), F.max("strict").alias("strict"))
    again = F.when(F.col("low") != F.col("high"), F.col("n")).otherwise(0)
    judged = held.groupBy("host", "node").agg(F.sum("n").alias("pages"), F.sum(again).alias("shared"), F.max(again).alias("most"), F.max("strict").alias("strict"))
    judged = judged.join(forms.groupBy("host").agg(F.sum("n").alias("all")), "host")
    loose = ~F.col("strict") & (F.col("shared") >= F.greatest(F.lit(LEAST_PAGES), F.col("pages") * LOOSE))
    fixed = F.col("most") >= F.greatest(F.lit(LEAST_PAGES), F.col("all") * STRICT)
    template = judged.where(loose | fixed).select("host", "node")
    return names.join(template, ["host", "node"], "left_semi").groupBy("host", "form").agg(F.collect_list(F.struct(F.col("number").alias("first"), "end")).alias("template"))


def _read(batches):
    block = pa.list_(pa.struct([("number", pa.int32()), ("text", pa.string()), ("named", pa.bool_())]))
    for batch in batches:
        hosts, forms, found = [], [], []
        for url, page in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            root = parse(page or "")
            forms.append(_signed(_digest(form_of(fold(root)))))
            hosts.append(host_of(url))
            found.append([{"number": s.number, "text": t, "named": x} for s, t, x in blocks(root)])
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(hosts, pa.string()), pa.array(forms, pa.int64()), pa.array(found, block)], ["page_id", "url", "host", "form", "blocks"])


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, and how many blocks the page has, the wrapper dropped (n_template) and names dropped (n_named)."""
    learnt = table(wrappers(pages), "wrappers")
    rows = pages.select("page_id", F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    read = rows.mapInArrow(_read, f"page_id {rows.schema['page_id'].dataType.simpleString()}, url string, host string, form bigint, blocks array<struct<number int, text string, named boolean>>")
    joined = read.join(learnt, ["host", "form"], "left")
    of_template = lambda b: F.coalesce(F.exists("template", lambda t: (b["number"] >= t["first"]) & (b["number"] < t["end"])), F.lit(False))
    left = F.filter("blocks", lambda b: ~of_template(b))
    joined = joined.withColumn("left", left).withColumn("kept", F.filter("left", lambda b: ~b["named"]))
    counts = F.size("blocks").alias("n_blocks"), (F.size("blocks") - F.size("left")).alias("n_template"), (F.size("left") - F.size("kept")).alias("n_named")
    return joined.select("page_id", "url", F.array_join(F.transform("kept", lambda b: b["text"]), " ").alias("text"), *counts)


def op2_html_extract(spark, sf_dir: str) -> DataFrame:
    out = extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))
    return out.select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"), "n_blocks", "n_template", "n_named")
