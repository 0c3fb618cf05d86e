"""HTML extraction by wrappers: union-free regular expressions inferred host by host.

1. A page becomes a stream of structural tokens (block tags, ``#`` for a run of text; inline
   tags belong to the text).  Runs of equal token groups fold into repeated groups.  Equal
   folded streams of a host are one layout; the lengths of its texts, their links and whether
   they ever vary are counted for each of its ``#`` in the same pass.
2. The layouts of a host are aligned one after the other, most frequent first: what both sides
   share stays, a group that repeats on either side becomes a repeated group, what only one side
   has becomes an optional group, and text becomes slots.  No alternatives (unions) arise.
   Layouts with too little in common, or without room in a wrapper of bounded size, start a
   wrapper of their own, as many as it takes: every layout has one.  This runs in rounds of
   bounded groups, so no host is gathered layout by layout; when rounds no longer find layouts
   to align, all pairs of those left are compared in tiles.
3. Each layout is matched against its host's wrappers, which adds up its counts by slot.
4. Each page is matched against its host's wrappers, and its texts are what their slots
   capture.  On a host of more than ``MOST_WRAPPERS`` wrappers, a page meets only the one its
   layout went into, found by a join on the layout.  A slot is template if its text is the same on all pages that have it (three or more,
   which are not all copies of one another), content if it varies.  The main text of a page are
   the slots inside the article, or else, less template, inside the deepest container that holds
   most of the text (by the slots' mean length), less what is mostly links, and never what
   stands below elements for menus, headers, footers, sidebars, notices, adverts, forms or
   comments.  Class words that may mean other things (``SUSPECT_WORDS``) only count where the
   slot is also linked, short or template.  Where that leaves a page without any text, its other
   slots that are not below such elements count.

Defined results: null and empty pages give empty text; broken markup (unclosed, crossed or cut
off tags) is read as browsers do, roughly; pages without a usable url share one host; repeated
rows each give a row; an empty table gives no rows; columns other than page_id, url and html are
ignored.  A match that takes long backtracking is repeated in time proportional to the stream
times the wrapper, with the same result.  Only with wrappers inferred from other pages can a page
match none; it is read by the wrapper of its own stream.  Alignment takes memory of at most
``CELLS`` numbers: longer stretches without a common landmark become optional groups on either side.
"""

from __future__ import annotations

import hashlib
import html as references
import json
import re
import zlib
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..scratch import Scratch

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|[^<]+|<", re.S)
ATTRIBUTE = re.compile(r"""([a-zA-Z_:][-\w:.]*)\s*(?:=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""")
# Kinds of elements and the words of class names.
RAW = frozenset("script style textarea title xmp noscript template svg math iframe noembed noframes".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset(
    "a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split()
)
DROPPED = frozenset("head nav footer aside form button select option datalist dialog menu object audio video canvas map applet fieldset label".split()) | RAW
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
MAIN = frozenset("article main".split())
DROPPED_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar toolbar".split())
DROPPED_WORDS = frozenset(
    """ad ads adv advert adverts advertisement advertising adslot adsense adbox adunit adwrap adcontainer adsbygoogle outbrain taboola sponsored
    sidebar comment comments commentlist disqus replies nav navbar navigation menu menus submenu breadcrumb breadcrumbs
    cookie cookies cookiebar cookiebanner consent gdpr popup modal overlay newsletter pagination pager skiplink copyright footer colophon masthead topbar paywall""".split()
)
SUSPECT_WORDS = frozenset(
    """sponsor sponsors promo promos promotion promotions banner banners rail related recommended recommendations share sharing social reply respond responses
    discussion notice notices alert alerts subscribe subscription signup login register widget widgets toolbar skip disclaimer""".split()
)
ABOUT_WORDS = frozenset("ad ads cookie cookies gdpr comment comments newsletter".split())
HEADER_WORDS, HEADER_NAMES = frozenset(["header"]), frozenset("header site-header page-header".split())
CLOSED_BY_SELF = {"p": {"p"}, "li": {"li"}, "td": {"td", "th"}, "th": {"td", "th"}, "tr": {"tr", "td", "th"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "option": {"option"}}
SCOPES = {"li": {"ul", "ol", "menu"}, "td": {"table"}, "th": {"table"}, "tr": {"table"}, "dt": {"dl"}, "dd": {"dl"}, "p": {"div", "article", "section", "li", "td", "body"}}
OPTIONAL_ENDS = frozenset(CLOSED_BY_SELF) | {"html", "body"}
DIGIT_RUN = re.compile(r"\d+")
CAMEL = re.compile(r"([a-z])([A-Z])")
NAME_WORD = re.compile(r"[a-z0-9]+")
SPACE = re.compile(r"[ \t\n\r\f\v\xa0 -     　]+")
#: Longest group of tokens that can repeat.
LONGEST_GROUP = 40
#: Nodes that alignment may add to the longest stream of a wrapper; wrappers of a host that its pages try in turn.
MOST_NODES, MOST_WRAPPERS = 6_000, 8
#: Layouts that one task aligns in a round, wrappers of each side of a tile.
ROUND, TILE = 64, 256
#: Characters of expressions that a worker keeps compiled, and from which on compiling for one page does not pay.
HELD, LARGE = 16_000_000, 40_000
#: Most cells of an alignment's table, share of the shorter stream that must agree, seconds of a match by backtracking.
CELLS, ALIKE, MATCH_SECONDS = 1_000_000, 0.4, 2.0
#: Bytes of all hosts' wrappers that may be broadcast.
BROADCAST_BYTES = 32 << 20
#: Pages that show a text to be template, and how short a text of a suspect name is.
TEMPLATE_PAGES, SHORT = 3, 80


def attributes(raw: str) -> dict[str, str]:
    out: dict[str, str] = {}
    for m in ATTRIBUTE.finditer(raw):
        value = m.group(2) or ""
        if value[:1] in "\"'" and value:
            value = value[1:-1]
        out.setdefault(m.group(1).lower(), value)
    return out


def _element(tag: str, raw: str) -> tuple[str, bool]:
    """The name of an element in slot paths, and whether its content is never main text."""
    if not raw.strip():
        return tag, tag in DROPPED
    a = attributes(raw)
    names = CAMEL.sub(r"\1-\2", f"{a.get('class', '')} {a.get('id', '')}").lower()
    style = a.get("style", "").replace(" ", "").lower()
    dropped = tag in DROPPED or "hidden" in a or a.get("aria-hidden") == "true" or "display:none" in style or "visibility:hidden" in style
    if tag not in MAIN and tag not in ("body", "html"):
        compounds = [NAME_WORD.findall(x) for x in names.split()]
        # the last word of a compound says what it is, the first one what it is about
        heads = {x[-1] for x in compounds if x}
        dropped = dropped or bool((heads | {x[0] for x in compounds if x and x[0] in ABOUT_WORDS}) & DROPPED_WORDS) or a.get("role", "").lower() in DROPPED_ROLES
        if heads & HEADER_WORDS and set(names.split()) & HEADER_NAMES:
            return f"{tag}.header", dropped
        if heads & SUSPECT_WORDS:
            return "~" + tag + "." + DIGIT_RUN.sub("0", ".".join(sorted(names.split()))), dropped
    if a.get("role", "").lower() == "main" or a.get("itemprop", "").lower() == "articlebody":
        return "main", dropped
    shown = ".".join(sorted(names.split()))
    return (tag + "." + DIGIT_RUN.sub("0", shown)) if shown else tag, dropped


def blocks(page: str | None) -> Iterator[tuple[str, str, str, int]]:
    """Events of a page: ("open" or "close", name, "", 0) and ("text", path, text, linked characters)."""
    stack: list[tuple[str, str, bool]] = []  # (tag, name, dropped here or above)
    parts: list[str] = []
    linked, in_link = 0, 0
    raw_until: str | None = None

    def flush() -> Iterator[tuple[str, str, str, int]]:
        nonlocal linked, parts
        if parts:
            text = SPACE.sub(" ", references.unescape("".join(parts))).strip()
            if text:
                path = "/".join(s[1] for s in stack)
                yield "text", ("!" if stack and stack[-1][2] else "") + path, text, min(linked, len(text))
            parts, linked = [], 0

    for m in TOKEN.finditer(page or ""):
        tag = m.group(2)
        if raw_until is not None:
            if tag is not None and m.group(1) and tag.lower() == raw_until:
                raw_until = None
            continue
        if tag is None:
            got = m.group(0)
            if not got.startswith(("<!", "<?")):
                parts.append(got)
                if in_link:
                    linked += len(got)
            continue
        tag = tag.lower()
        closing = bool(m.group(1))
        if tag in INLINE:
            if tag == "a":
                in_link = 0 if closing else 1
            elif tag == "br":
                parts.append(" ")
            continue
        yield from flush()
        in_link = 0
        if closing:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == tag:
                    for gone in reversed(stack[k:]):
                        yield "close", gone[1], "", 0
                    del stack[k:]
                    break
            continue
        if tag in RAW:
            if not m.group(3).rstrip().endswith("/"):
                raw_until = tag
            continue
        if tag == "body":
            while stack and stack[-1][0] == "head":
                yield "close", stack.pop()[1], "", 0
        shut = CLOSED_BY_SELF.get(tag) or ({"p"} if tag not in VOID else set())
        scope = SCOPES.get(tag, {"div", "article", "section", "td", "body", "main"})
        for k in range(len(stack) - 1, -1, -1):
            if stack[k][0] in shut:
                for gone in reversed(stack[k:]):
                    yield "close", gone[1], "", 0
                del stack[k:]
                break
            if stack[k][0] in scope:
                break
        if tag in VOID:
            continue
        name, dropped = _element(tag, m.group(3))
        inside_main = any(s[1].split(".")[0] in MAIN for s in stack)
        if tag == "header" or name.endswith(".header"):
            dropped = dropped or not inside_main
            if inside_main:
                name = "header"
        elif stack and stack[-1][1] == "header" and tag not in HEADINGS:
            dropped = True  # an article's own header keeps its headings only
        stack.append((tag, name, dropped or bool(stack and stack[-1][2])))
        yield "open", name, "", 0
    yield from flush()
    for gone in reversed(stack):
        yield "close", gone[1], "", 0


# ---- wrappers: a list of nodes; a node is a token (str), or [mark, nodes] with mark "+" or "?"


def fold(tokens: list) -> list:
    """Runs of equal neighbouring groups become repeated groups, shortest groups first."""
    for size in range(1, LONGEST_GROUP + 1):
        out: list = []
        i, n = 0, len(tokens)
        while i < n:
            unit = tokens[i : i + size]
            j = i + size
            if len(unit) == size and tokens[j : j + size] == unit:
                while tokens[j : j + size] == unit:
                    j += size
                out.append(unit[0] if size == 1 and isinstance(unit[0], list) and unit[0][0] == "+" else ["+", unit])
                i = j
            else:
                out.append(tokens[i])
                i += 1
        tokens = out
        if size > len(tokens):
            break
    return tokens


def tokens_of(page: str | None) -> tuple[list[str], list[tuple[str, str, int]]]:
    """The token stream of a page, and (path, text, linked characters) of each ``#`` in it."""
    tokens, texts = [], []
    for kind, name, text, links in blocks(page):
        tokens.append(name if kind == "open" else "/" + name if kind == "close" else "#")
        if kind == "text":
            texts.append((name, text, links))
    return tokens, texts


def stream(page: str | None) -> list:
    """The folded token stream of a page."""
    return fold(tokens_of(page)[0])


def _absorb(nodes: list, groups: list) -> list:
    """Where ``nodes`` spells a repeated group once, it becomes that group."""
    starts: dict[str, list] = {}
    for g in groups:
        if isinstance(g[1][0], str):
            starts.setdefault(g[1][0], []).append(g)
    out, i, changed = [], 0, False
    while i < len(nodes):
        x = nodes[i]
        for g in starts.get(x, ()) if isinstance(x, str) else ():
            if nodes[i : i + len(g[1])] == g[1]:
                out.append(g)
                i += len(g[1])
                changed = True
                break
        else:
            out.append(x)
            i += 1
    return fold(out) if changed else nodes


def groups_of(nodes: list) -> list:
    return [x for x in nodes if isinstance(x, list) and x[0] == "+"]


def opened(nodes: list) -> list[tuple]:
    """(node, number of its optional group or None) with the optional groups opened."""
    out = []
    for n, x in enumerate(nodes):
        optional = isinstance(x, list) and x[0] == "?"
        out += [(y, n if optional else None) for y in (x[1] if optional else [x])]
    return out


def matched(x: list[int], y: list[int]) -> list[tuple[int, int]]:
    """Places of a common subsequence, in memory of ``CELLS`` numbers.

    Equal ends first, then landmarks (codes that occur once on both sides) split the rest;
    between two landmarks the longest subsequence, if its table is not too large.
    """
    out: list[tuple[int, int]] = []
    todo = [(0, len(x), 0, len(y))]
    while todo:
        a, b, c, d = todo.pop()
        while a < b and c < d and x[a] == y[c]:
            out.append((a, c))
            a, c = a + 1, c + 1
        while a < b and c < d and x[b - 1] == y[d - 1]:
            b, d = b - 1, d - 1
            out.append((b, d))
        if a == b or c == d:
            continue
        if (b - a) * (d - c) <= CELLS:
            out += [(i + a, j + c) for i, j in _longest(x[a:b], y[c:d])]
            continue
        once = {}
        for side, (own, low, high) in enumerate(((x, a, b), (y, c, d))):
            for k in range(low, high):
                places = once.setdefault(own[k], ([], []))
                places[side].append(k)
        marks = sorted((p[0], q[0]) for p, q in once.values() if len(p) == 1 and len(q) == 1)
        chain: list[int] = []  # the longest run of landmarks that ascends on both sides
        ends: list[int] = []
        before = []
        for n, (_, j) in enumerate(marks):
            at = bisect_left(ends, j)
            before.append(chain[at - 1] if at else -1)
            if at == len(ends):
                ends.append(j)
                chain.append(n)
            else:
                ends[at], chain[at] = j, n
        n = chain[-1] if chain else -1
        picked = []
        while n >= 0:
            picked.append(marks[n])
            n = before[n]
        for i, j in picked:
            out.append((i, j))
            todo.append((i + 1, b, j + 1, d))
            b, d = i, j
        if picked:
            todo.append((a, b, c, d))
    return sorted(out)


def _longest(x: list[int], y: list[int]) -> list[tuple[int, int]]:
    n, m = len(x), len(y)
    best = [[0] * (m + 1) for _ in range(n + 1)]
    for i in range(n - 1, -1, -1):
        row, below, own = best[i], best[i + 1], x[i]
        for j in range(m - 1, -1, -1):
            row[j] = below[j + 1] + 1 if own == y[j] else max(below[j], row[j + 1])
    out, i, j = [], 0, 0
    while i < n and j < m:
        if x[i] == y[j]:
            out.append((i, j))
            i, j = i + 1, j + 1
        elif best[i + 1][j] >= best[i][j + 1]:
            i += 1
        else:
            j += 1
    return out


def align(a: list, b: list) -> list:
    """The union-free expression that both match: mismatches become repeated or optional groups."""
    if a == b:
        return a
    a = _absorb(a, groups_of(b))
    b = _absorb(b, groups_of(a))
    # tokens inside optional groups are aligned like others; what they hold stays optional
    left, right = opened(a), opened(b)
    codes: dict[str, int] = {}
    code = lambda side: [codes.setdefault(x if isinstance(x, str) else json.dumps(x), len(codes)) for x, _ in side]
    pairs = matched(code(left), code(right))
    marked: list[tuple] = []  # (node, what it depends on); nodes of one optional group come or go together
    i = j = 0
    for p, q in [*pairs, (len(left), len(right))]:
        marked += [(x, ("left", g)) for x, g in left[i:p]] + [(x, ("right", g)) for x, g in right[j:q]]
        if p < len(left):
            marked.append((left[p][0], None if left[p][1] is None and right[q][1] is None else (left[p][1], right[q][1])))
        i, j = p + 1, q + 1
    out: list = []
    last = None
    for node, mark in marked:
        if mark is None:
            out.append(node)
        elif mark == last:
            out[-1][1].append(node)
        else:
            out.append(["?", [node]])
        last = mark
    return out


def bag(nodes: list) -> Counter:
    return Counter(t if isinstance(t, str) else json.dumps(t) for t, _ in opened(nodes))


def alike(x: Counter, y: Counter) -> float:
    """How much of the shorter stream's tokens the other one has, in any order."""
    shorter = min(x.total(), y.total())
    return (x & y).total() / shorter if shorter else 1.0


def room(longest: int) -> int:
    """Characters that a wrapper may have whose longest stream has so many."""
    return 24 * MOST_NODES + longest


def fits(x: Counter, y: Counter, longest: int) -> bool:
    """Whether two sides are alike and what they hold together has room in one wrapper."""
    return alike(x, y) >= ALIKE and sum((len(t) + 4) * n for t, n in (x | y).items()) <= room(longest)


class Family:
    """A wrapper, the length of its longest stream and the numbers of its members."""

    def __init__(self, nodes: list, longest: int, member: int):
        self.nodes, self.longest, self.members, self.bag = nodes, longest, [member], bag(nodes)

    def takes(self, nodes: list, own: Counter, longest: int, member: int) -> bool:
        if self.nodes != nodes:
            longest = max(longest, self.longest)
            if not fits(self.bag, own, longest):
                return False
            both = align(self.nodes, nodes)
            if len(json.dumps(both)) > room(longest):
                return False
            self.nodes, self.longest, self.bag = both, longest, bag(both)
        self.members.append(member)
        return True


def families(streams: Iterable[tuple[list, int]]) -> list[Family]:
    """The wrappers of some streams and wrappers, given with the length of their longest stream; each is in one."""
    out: list[Family] = []
    for n, (s, longest) in enumerate(streams):
        own = bag(s)
        if not any(f.takes(s, own, longest, n) for f in sorted(out, key=lambda f: -alike(f.bag, own))):
            out.append(Family(s, longest, n))
    return out


def merged(streams: Iterable[list]) -> list[list]:
    """The wrappers of some streams; every stream matches one."""
    return [f.nodes for f in families((s, len(json.dumps(s))) for s in streams)]


def shown(nodes: list) -> str:
    """A wrapper as text: tokens, ``( )+`` and ``( )?``."""
    return " ".join(x if isinstance(x, str) else f"( {shown(x[1])} ){x[0]}" for x in nodes)


def as_regex(nodes: list) -> str:
    """A pattern over the unfolded token stream written with a space after each token."""
    return "".join(re.escape(x) + " " if isinstance(x, str) else f"(?:{as_regex(x[1])}){x[0]}" for x in nodes)


class Matcher:
    """Finds the slots of a token stream: which ``#`` of an expression captures each of its texts."""

    def __init__(self, nodes: list):
        self.codes: dict[str, str] = {"#": "#"}
        self.slots = 0
        self.nodes = nodes
        self.steps: list[tuple] = []
        self.known: dict[str, list[int] | None] = {}  # for large expressions only
        self.text = self._pattern(nodes)
        self.pattern: regex.Pattern | None = None

    def _pattern(self, nodes: list) -> str:
        out = []
        for x in nodes:
            if x == "#":
                self.slots += 1
                out.append("(#)")
            elif isinstance(x, str):
                out.append(self.codes.setdefault(x, chr(0xF0000 + len(self.codes))))
            else:
                out.append(f"(?:{self._pattern(x[1])}){x[0]}")
        return "".join(out)

    def match(self, tokens: list[str]) -> list[int] | None:
        """The slot of each ``#`` of the stream, in order."""
        if self.steps:
            return self.match_at_once(tokens)
        try:
            string = "".join([self.codes[t] for t in tokens])
            if string in self.known:
                return self.known[string]
            if self.pattern is None:
                self.pattern = regex.compile(self.text)
            found = self.pattern.fullmatch(string, timeout=MATCH_SECONDS)
        except KeyError:
            return None
        except TimeoutError:
            return self.match_at_once(tokens)
        places = sorted((at, k) for k in range(self.slots) for at, _ in found.spans(k + 1)) if found else None
        out = None if places is None else [k for _, k in places]
        if self.slots > 500:
            if len(self.known) >= 200:
                self.known.clear()
            self.known[string] = out
        return out

    def match_at_once(self, tokens: list[str]) -> list[int] | None:
        """The same without backtracking: all states of the expression advance together, preferred ones first."""
        if not self.steps:
            self._lay_out(self.nodes, 0)
            self.steps.append(("end",))
        steps = self.steps

        def reach(at: int, slots: tuple | None, seen: set[int], out: list) -> None:
            todo = [at]
            while todo:
                at = todo.pop()
                if at in seen:
                    continue
                seen.add(at)
                if steps[at][0] == "either":
                    todo += [steps[at][2], steps[at][1]]
                else:
                    out.append((at, slots))

        now: list[tuple[int, tuple | None]] = []
        reach(0, None, set(), now)
        for token in tokens:
            following: list[tuple[int, tuple | None]] = []
            seen: set[int] = set()
            for at, slots in now:
                if steps[at][0] == "token" and steps[at][1] == token:
                    reach(at + 1, slots if steps[at][2] is None else (steps[at][2], slots), seen, following)
            now = following
            if not now:
                return None
        for at, slots in now:
            if steps[at][0] == "end":
                found = []
                while slots is not None:
                    found.append(slots[0])
                    slots = slots[1]
                return found[::-1]
        return None

    def _lay_out(self, nodes: list, slot: int) -> int:
        """The expression as steps: ("token", token, slot) and ("either", preferred step, other step)."""
        for x in nodes:
            if isinstance(x, str):
                self.steps.append(("token", x, slot if x == "#" else None))
                slot += x == "#"
            elif x[0] == "+":
                first = len(self.steps)
                slot = self._lay_out(x[1], slot)
                self.steps.append(("either", first, len(self.steps) + 1))
            else:
                first = len(self.steps)
                self.steps.append(())
                slot = self._lay_out(x[1], slot)
                self.steps[first] = ("either", first + 1, len(self.steps))
        return slot


def sample(nodes: list, first: int = 0) -> tuple[list[tuple[str, int]], int]:
    """A stream that the expression matches, repeated groups twice: (token, number of its ``#``)."""
    out: list[tuple[str, int]] = []
    for x in nodes:
        if isinstance(x, str):
            out.append((x, first if x == "#" else -1))
            first += x == "#"
        else:
            inner, first = sample(x[1], first)
            out += inner * (2 if x[0] == "+" else 1)
    return out, first


def host_column() -> F.Column:
    host = F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]+)", 1))
    return host


SEEN = "host string, layout long, stream string, slot int, pages long, chars long, linked long, low long, high long, low_page long, high_page long"
COUNTS = ("pages", "chars", "linked", "low", "high", "low_page", "high_page")


def layout_number(shape: str) -> int:
    return int.from_bytes(hashlib.blake2b(shape.encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little") >> 1


def layouts(pages: DataFrame) -> DataFrame:
    """A row a layout of a host (slot -1, with its stream) and one a slot of it, from every page, in one pass."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[str, tuple[int, Matcher]] = {}
        held = 0
        for batch in batches:
            rows: dict[tuple, list] = {}
            for host, page in zip(batch["host"].to_pylist(), batch["html"].to_pylist(), strict=True):
                tokens, texts = tokens_of(page)
                if not texts:
                    continue
                folded = fold(tokens)
                shape = json.dumps(folded)
                if shape not in known:
                    if len(known) >= 2_000 or held + len(shape) > HELD:
                        known.clear()
                        held = 0
                    known[shape] = (layout_number(shape), Matcher(folded))
                    held += len(shape)
                layout, matcher = known[shape]
                found = matcher.match(tokens) if len(shape) < LARGE else matcher.match_at_once(tokens)
                marks = [zlib.crc32(text.encode("utf-8", "surrogatepass")) for _, text, _ in texts]
                whole = zlib.crc32(np.array(marks, dtype="<u4").tobytes())
                own: dict[int, list] = {}
                for slot, (_, text, links), mark in zip(found, texts, marks, strict=True):
                    o = own.setdefault(slot, [0, 0, 0])
                    o[0] += len(text)
                    o[1] += links
                    o[2] = zlib.crc32(mark.to_bytes(4, "little"), o[2])
                rows.setdefault((host, layout, shape, -1), [0, 0, 0, 0, 0, 0, 0])[0] += 1
                for slot, (chars, links, mark) in own.items():
                    o = rows.setdefault((host, layout, "", slot), [0, 0, 0, mark, mark, whole, whole])
                    o[0] += 1
                    o[1] += chars
                    o[2] += links
                    o[3], o[4], o[5], o[6] = min(o[3], mark), max(o[4], mark), min(o[5], whole), max(o[6], whole)
            columns = [[k[i] for k in rows] for i in range(4)] + [[v[i] for v in rows.values()] for i in range(7)]
            types = [pa.string(), pa.int64(), pa.string(), pa.int32(), *[pa.int64()] * 7]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["host", "layout", "stream", "slot", *COUNTS])

    seen = pages.select(host_column().alias("host"), "html").mapInArrow(read, SEEN)
    return seen.groupBy("host", "layout", "stream", "slot").agg(*_added())


def _added() -> list[F.Column]:
    return [(F.sum if c in ("pages", "chars", "linked") else F.min if c.startswith("low") else F.max)(c).alias(c) for c in COUNTS]


WRAPPERS = "host string, id long, wrapper string, pages long, longest long, number int, into long"


def inferred(seen: DataFrame, scratch: Scratch) -> tuple[DataFrame, list[DataFrame]]:
    """(host, id, wrapper, number) of every wrapper, and by round (host, id, into): what went into which other.

    A layout's wrapper starts as its own stream, under the layout's number.
    """

    def merge(group: pa.Table) -> pa.Table:
        # the most frequent layout first: it shapes the wrapper
        rows = sorted(group.to_pylist(), key=lambda r: (-r["pages"], r["wrapper"]))
        out = []
        for number, f in enumerate(families((json.loads(r["wrapper"]), r["longest"]) for r in rows)):
            own = [rows[n] for n in f.members]
            first = own[0]["id"]
            out.append((own[0]["host"], first, json.dumps(f.nodes), sum(r["pages"] for r in own), f.longest, number, None))
            out += [(r["host"], r["id"], None, None, None, None, first) for r in own[1:]]
        types = (pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int32(), pa.int64())
        return pa.table({f.split()[0]: pa.array([r[i] for r in out], t) for i, (f, t) in enumerate(zip(WRAPPERS.split(", "), types, strict=True))})

    def heavier(group: pa.Table) -> pa.Table:
        """For each wrapper of a tile the first of those before it, by pages, that it fits."""
        rows = sorted(group.to_pylist(), key=lambda r: (-r["pages"], r["id"]))
        bags = [bag(json.loads(r["wrapper"])) for r in rows]
        found = []
        for n, r in enumerate(rows):
            for k in range(n):
                met = rows[k]["g"] == r["g"] and r["low"] != r["high"]  # pairs of one group meet in its own tile
                if not met and fits(bags[k], bags[n], max(r["longest"], rows[k]["longest"])):
                    found.append((r["host"], r["id"], -rows[k]["pages"], rows[k]["id"]))
                    break
        types = (pa.string(), pa.int64(), pa.int64(), pa.int64())
        return pa.table({name: pa.array([r[i] for r in found], t) for i, (name, t) in enumerate(zip(("host", "id", "less", "other"), types, strict=True))})

    def groups(count: str, most: int) -> F.Column:
        return F.ceil(F.col(count) / most).cast("int")

    now = seen.filter("slot = -1").select("host", F.col("layout").alias("id"), F.col("stream").alias("wrapper"), "pages", F.length("stream").cast("long").alias("longest"))
    ended, links = [], []
    stuck: DataFrame | None = None
    step, before = 0, None
    while True:
        sizes = scratch.put(now.groupBy("host").agg(F.count("*").alias("n")).withColumn("groups", groups("n", ROUND)), "sizes")
        many = sizes.filter("groups > 1")
        if before is not None:
            # rounds no longer pay: much of what is left differs, or has no room; few are soon compared in tiles
            least = F.when(F.col("n") <= 16 * TILE, 0.5).otherwise(0.75)
            slow = many.join(before.select("host", F.col("n").alias("was")), "host").filter(F.col("n") > least * F.col("was")).select("host")
            left = now.join(slow, "host", "left_semi")
            stuck = left if stuck is None else stuck.unionByName(left)
            now, sizes = now.join(slow, "host", "left_anti"), sizes.join(slow, "host", "left_anti")
            many = sizes.filter("groups > 1")
        salted = now.join(sizes, "host").withColumn("g", F.pmod(F.xxhash64("wrapper", F.lit(step)), F.col("groups")))
        out = scratch.put(salted.select("host", "id", "wrapper", "pages", "longest", "g").groupBy("host", "g").applyInArrow(merge, WRAPPERS), "wrappers")
        links.append(out.filter("into is not null").select("host", "id", "into"))
        kept = out.filter("into is null").drop("into")
        if many.isEmpty():
            ended.append(kept)
            break
        ended.append(kept.join(many.select("host"), "host", "left_anti"))
        now, before, step = kept.join(many.select("host"), "host", "left_semi").drop("number"), many, step + 1

    while stuck is not None and not stuck.isEmpty():
        # all pairs: each group of wrappers of a host meets each other one in a tile
        sizes = scratch.put(stuck.groupBy("host").agg(F.count("*").alias("n")).withColumn("groups", groups("n", TILE)), "sizes")
        dealt = stuck.join(sizes, "host").withColumn("g", F.pmod(F.xxhash64("id"), F.col("groups")).cast("int")).withColumn("t", F.explode(F.sequence(F.lit(0), F.col("groups") - 1)))
        tiles = dealt.select("host", "id", "wrapper", "pages", "longest", "g", F.least("g", "t").alias("low"), F.greatest("g", "t").alias("high"))
        pairs = tiles.groupBy("host", "low", "high").applyInArrow(heavier, "host string, id long, less long, other long")
        first = scratch.put(pairs.groupBy("host", "id").agg(F.min(F.struct("less", "other"))["other"].alias("other")), "pairs")
        # a wrapper joins the first one it fits if that one joins none
        joins = first.join(first.select("host", F.col("id").alias("other")), ["host", "other"], "left_anti")
        stars = stuck.join(joins, ["host", "id"], "left").withColumn("g", F.coalesce("other", "id")).select("host", "id", "wrapper", "pages", "longest", "g")
        several = stars.withColumn("n", F.count("*").over(Window.partitionBy("host", "g")))
        out = scratch.put(several.filter("n > 1").drop("n").groupBy("host", "g").applyInArrow(merge, WRAPPERS), "wrappers")
        alone = several.filter("n = 1").drop("n", "g")
        link = out.filter("into is not null").select("host", "id", "into")
        links.append(link)
        stuck = scratch.put(alone.unionByName(out.filter("into is null").drop("number", "into")), "stuck")
        still = link.select("host").distinct()
        ended.append(stuck.join(still, "host", "left_anti").withColumn("number", F.lit(0)))
        stuck = stuck.join(still, "host", "left_semi")

    found = ended[0]
    for more in ended[1:]:
        found = found.unionByName(more)
    return found.select("host", "id", "wrapper", "number"), links


def models(pages: DataFrame) -> DataFrame:
    """(host, home, layout, model): the wrappers of each host and what is known of their slots, packed.

    A host of up to ``MOST_WRAPPERS`` wrappers has one row, of home -1.  Others have a row a wrapper,
    whose home is its id, and one for each of their layouts, with no model but the home it belongs to.
    """
    scratch = Scratch(pages.sparkSession, "wrappers")
    seen = scratch.put(layouts(pages), "seen")
    found, links = inferred(seen, scratch)
    homed = found.join(found.groupBy("host").agg(F.count("*").alias("n")), "host").withColumn("home", F.when(F.col("n") > MOST_WRAPPERS, F.col("id")).otherwise(-1))
    ordered = F.array_sort(F.collect_list(F.struct("number", "id", "wrapper")))["wrapper"]
    units = scratch.put(homed.groupBy("host", "home").agg(F.concat(F.lit("["), F.concat_ws(", ", ordered), F.lit("]")).alias("wrappers")), "units")

    shapes = seen.filter("slot = -1").select("host", "layout", "stream")
    wide = units.filter("home >= 0").select("host").distinct()
    homes = None
    if wide.isEmpty():
        shapes = shapes.withColumn("home", F.lit(-1).cast("long"))
    else:
        homes = shapes.join(wide, "host", "left_semi").select("host", "layout", F.col("layout").alias("home"))
        for link in links:
            homes = homes.join(link.withColumnRenamed("id", "home"), ["host", "home"], "left").select("host", "layout", F.coalesce("into", "home").alias("home"))
        homes = scratch.put(homes, "homes")
        shapes = shapes.join(homes, ["host", "layout"], "left").withColumn("home", F.coalesce("home", F.lit(-1)))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The wrapper's slot of each slot of a layout."""
        known: dict[str, list[Matcher]] = {}
        for batch in batches:
            rows = []
            for host, home, layout, shape, text in zip(*[batch[c].to_pylist() for c in ("host", "home", "layout", "stream", "wrappers")], strict=True):
                if text not in known:
                    known.clear()
                    known[text] = [Matcher(w) for w in json.loads(text)]
                tokens = sample(json.loads(shape))[0]
                slots = [n for t, n in tokens if t == "#"]
                for number, matcher in enumerate(known[text]):
                    got = matcher.match([t for t, _ in tokens])
                    if got is not None:
                        rows += [(host, home, layout, n, number, k) for n, k in dict(zip(reversed(slots), reversed(got), strict=True)).items()]
                        break
            types = (pa.string(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(types)], names=["host", "home", "layout", "slot", "number", "place"])

    joined = shapes.join(units, ["host", "home"]).select("host", "home", "layout", "stream", "wrappers")
    placed = joined.sortWithinPartitions("host", "home").mapInArrow(place, "host string, home long, layout long, slot int, number int, place int")
    counted = seen.filter("slot >= 0").join(placed, ["host", "layout", "slot"]).groupBy("host", "home", "number", "place").agg(*_added())
    # as many slots as the wrappers of a row have, which is bounded
    slots = counted.groupBy("host", "home").agg(F.collect_list(F.struct("number", "place", *COUNTS)).alias("slots"))

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            packed = []
            for text, own in zip(batch["wrappers"].to_pylist(), batch["slots"].to_pylist(), strict=True):
                stats = sorted([s["number"], s["place"], s["chars"] / s["pages"], s["linked"] / max(1, s["chars"]), s["low"] == s["high"] and s["low_page"] != s["high_page"] and s["pages"] >= TEMPLATE_PAGES] for s in own or ())
                packed.append(zlib.compress(json.dumps([json.loads(text), stats]).encode("utf-8", "surrogatepass")))
            layout = pa.nulls(len(packed), pa.int64())
            yield pa.RecordBatch.from_arrays([batch["host"], batch["home"], layout, pa.array(packed, pa.binary())], names=["host", "home", "layout", "model"])

    packed = units.join(slots, ["host", "home"], "left").mapInArrow(pack, "host string, home long, layout long, model binary")
    if homes is not None:
        packed = packed.unionByName(homes.select("host", "home", "layout", F.lit(None).cast("binary").alias("model")))
    out = scratch.put(packed, "models")
    scratch.drop_all(but=out)
    return out


def wrappers(pages: DataFrame) -> DataFrame:
    """(host, wrapper): the inferred expressions of each host, one row each, to be read by people."""

    def show(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [(h, shown(w)) for h, m in zip(batch["host"].to_pylist(), batch["model"].to_pylist(), strict=True) for w in Model(m).wrappers]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.string()) for i in (0, 1)], names=["host", "wrapper"])

    return models(pages).filter("model is not null").select("host", "model").mapInArrow(show, "host string, wrapper string")


class Model:
    """The wrappers of a host; ``text`` gives the main text of a page."""

    def __init__(self, packed: bytes | None):
        text = zlib.decompress(packed).decode("utf-8", "surrogatepass") if packed else "[[], []]"
        self.size = len(text)
        self.wrappers, stats = json.loads(text)
        self.matchers = [Matcher(w) for w in self.wrappers]
        self.stats = {(n, k): (chars, linked, template) for n, k, chars, linked, template in stats}
        self.labels: dict[frozenset, set[tuple]] = {}

    def text(self, page: str | None) -> str:
        tokens, texts = tokens_of(page)
        if not texts:
            return ""
        for number, matcher in enumerate(self.matchers):
            found = matcher.match(tokens)
            if found is not None:
                captured = [(path, (number, slot)) for (path, _, _), slot in zip(texts, found, strict=True)]
                layout = frozenset(captured)
                kept = self.labels.get(layout)
                if kept is None:
                    if len(self.labels) >= 10_000:
                        self.labels.clear()
                    kept = self.labels[layout] = main_slots({c: self.stats.get(c[1], (1.0, 0.0, False)) for c in layout})
                break
        else:
            # the wrapper of its own stream: what it knows of a slot is this page
            folded = fold(tokens)
            found = Matcher(folded).match_at_once(tokens)
            captured = [(path, slot) for (path, _, _), slot in zip(texts, found, strict=True)]
            own: dict[tuple, tuple[int, int]] = {}
            for c, (_, text, links) in zip(captured, texts, strict=True):
                chars, linked = own.get(c, (0, 0))
                own[c] = (chars + len(text), linked + links)
            kept = main_slots({c: (chars, linked / max(1, chars), False) for c, (chars, linked) in own.items()})
        return "\n\n".join(text for c, (_, text, _) in zip(captured, texts, strict=True) if c in kept)


def _last(path: str) -> str:
    return path.rsplit("/", 1)[-1].split(".")[0]


def main_slots(slots: dict[tuple, tuple[float, float, bool]]) -> set[tuple]:
    """The main text among a page's slots: (path, slot) to (mean characters, linked share, is template)."""
    mine = {c: s for c, s in sorted(slots.items()) if not c[0].startswith("!")}
    if all(s[2] for s in mine.values()):
        mine = {c: (s[0], s[1], False) for c, s in mine.items()}
    inside = {c: s for c, s in mine.items() if any(part.split(".")[0] in MAIN for part in c[0].split("/"))}
    weigh = lambda some: sum(s[0] for s in some.values())
    if inside and weigh(inside) >= 0.25 * weigh(mine):
        # what an article repeats on every page is its own, unless its name is suspect
        region = {c: s for c, s in inside.items() if s[1] <= 0.8 or _last(c[0]) in HEADINGS | {"p"}}
        outside = False
    else:
        outside = True
        plain = {c: s for c, s in mine.items() if s[1] <= 0.5} or mine
        under: dict[str, float] = {}
        for (path, _), (chars, _, template) in plain.items():
            steps = path.split("/")
            for k in range(1, len(steps)):
                above = "/".join(steps[:k])
                under[above] = under.get(above, 0.0) + (0.0 if template else chars)
        deep = [p for p, c in under.items() if c >= 0.6 * sum(s[0] for s in plain.values() if not s[2])]
        top = max(deep, key=lambda p: (p.count("/"), under[p], p)) if deep else None
        region = {c: s for c, s in plain.items() if top is None or c[0].startswith(top + "/")}
    varied = outside and any(not s[2] for s in region.values())
    kept = {c for c, (chars, linked, template) in region.items() if not (template and varied) and not ("~" in c[0] and (linked >= 0.3 or template or chars < SHORT))}
    return kept or {c for c, s in mine.items() if s[1] <= 0.8} or set(mine)


def _few(df: DataFrame) -> DataFrame:
    """Broadcast, if it is small enough."""
    size = sum((F.octet_length(c) if t in ("string", "binary") else F.lit(8) for c, t in df.dtypes), F.lit(0))
    return F.broadcast(df) if (df.agg(F.sum(size)).first()[0] or 0) <= BROADCAST_BYTES else df


def extract(pages: DataFrame, found: DataFrame | None = None) -> DataFrame:
    """(page_id, url, text, n_chars) of every page, as the wrappers of its host capture it."""
    found = models(pages) if found is None else found
    own = pages.select("page_id", "url", "html").withColumn("__host", host_column())
    id_type = own.schema["page_id"].dataType.simpleString()
    by_host = found.filter("home = -1").select(F.col("host").alias("__host"), "model")
    homes = found.filter("layout is not null").select(F.col("host").alias("__host"), F.col("layout").alias("__layout"), "home")
    shown_to = ["page_id", "url", "html", "model"]
    if homes.isEmpty():
        ready = own.join(_few(by_host), "__host", "left").select(*shown_to)
    else:

        def key(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                numbers = []
                for page in batch["html"].to_pylist():
                    tokens, texts = tokens_of(page)
                    numbers.append(layout_number(json.dumps(fold(tokens))) if texts else None)
                yield pa.RecordBatch.from_arrays([*(batch[c] for c in ("page_id", "url", "html", "__host")), pa.array(numbers, pa.int64())], names=["page_id", "url", "html", "__host", "__layout"])

        wide = _few(homes.select("__host").distinct())
        by_home = found.filter("home >= 0 and model is not null").select(F.col("host").alias("__host"), "home", "model")
        keyed = own.join(wide, "__host", "left_semi").select("page_id", "url", "html", "__host").mapInArrow(key, f"page_id {id_type}, url string, html string, __host string, __layout long")
        keyed = keyed.join(_few(homes), ["__host", "__layout"], "left").join(_few(by_home), ["__host", "home"], "left").select(*shown_to)
        ready = own.join(wide, "__host", "left_anti").join(_few(by_host), "__host", "left").select(*shown_to).unionByName(keyed)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[bytes | None, Model] = {}
        held = 0
        for batch in batches:
            texts = []
            for page, packed in zip(batch["html"].to_pylist(), batch["model"].to_pylist(), strict=True):
                own = known.get(packed)
                if own is None:
                    own = Model(packed)
                    if len(known) >= 500 or held + own.size > HELD:
                        known.clear()
                        held = 0
                    known[packed] = own
                    held += own.size
                texts.append(own.text(page))
            yield pa.RecordBatch.from_arrays([batch["page_id"], batch["url"], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return ready.mapInArrow(read, f"page_id {id_type}, url string, text string, n_chars long")
