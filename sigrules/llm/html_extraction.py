"""Main text of web pages by union-free wrapper inference.

Pages of one host come from one program. Its template is inferred as a union-free regular
expression, kept as a tree: each container's content is a sequence of tags, text slots and
containers, where every item may be optional or repeated. A page's sequences are folded,
so that adjacent equal groups become one repeated group, and aligned with the expression
so far; what only one side has becomes optional. No alternatives are ever formed.

A text that stands in a container's slots on nearly all pages is the template's own. The content
region is the container of the expression that holds most of the varying slots' text; a
container that the pages declare as their article counts as such if it holds half of it.

A page is extracted by matching it with its host's expression from the root down to the
region: the main text is the text of the slots there, without the template's own and
without parts whose tags or names say that they are menus, sidebars, adverts, notices,
forms or reader comments. Names that may as well stand for parts of an article (header,
share, related, ...) drop a part inside a declared article only if most of its text is in
links. A page of a host with too few pages for an expression, or one that doesn't match,
has its declared article as its region, or else a container named as content, or all.

A host's expression is inferred from all of its pages. They are dealt by their hashes into
parts of some ``PART`` pages; each part has an expression of its own, and these are merged in
the order of the parts. A text that nearly all pages have is one that nearly all pages of
some part have, so parts keep these texts only, and a second pass over all pages counts them
by the merged expression. No task holds more than a part's pages, however many a host has.

Defined results: null html gives an empty text and 0 characters; a null or malformed url
belongs to the host ''; rows with equal page_id are extracted each; no rows give none;
other columns of the input are not returned. Parsing and matching take time in proportion
to the page, however deep or broken its markup is.
"""

from __future__ import annotations

import json
import pickle
import re
from collections import Counter
from difflib import SequenceMatcher
from html import unescape
from itertools import accumulate
from urllib.parse import urlsplit

import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigrules.llm.batches import arrow_map

MIN_PAGES = 3
#: pages of a host that are learned from at once, on average
PART = 1000
#: numbers of parts of so many hosts may be sent to every task
MAX_HOSTS = 200_000
#: wrappers up to this many bytes in all are sent to every task; beyond, pages meet them by a join
MAX_SENT = 32 << 20
#: parts into which a host's pages are dealt for that join
SALTS = 32
LONGEST_GROUP = 12
#: sequences whose lengths multiply to more than this are aligned by the number of each sign, not by a longest match
LONG_MATCH = 1 << 18
#: shares: of pages with one text in a slot; of text in the region; in a declared article; in links
FIXED, MOST, DECLARED, LINKS = 0.9, 0.6, 0.5, 0.5

_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)>|<[!?/][^>]*(?:>|\Z)|<[a-zA-Z][^>]*(?:>|\Z)""", re.S)
_ATTR = re.compile(r"""([a-zA-Z_:][\w:.-]*)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""")
_SPACE = re.compile(r"\s+")

#: HTML's own groups of elements.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe template svg".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split())
CONTAINER = frozenset("article aside blockquote body center details dialog div dl fieldset figure footer form header main menu nav ol section table td ul".split())
DROPPED_TAGS = frozenset("nav footer aside form dialog menu button select option label input fieldset object embed canvas audio video head".split())
DROPPED_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
#: Words in classes and ids that name what is no part of an article, and what may be one.
DROPPED_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising sponsor sponsored promo nav navbar navigation menu breadcrumb breadcrumbs sidebar "
    "comment comments commentlist disqus cookie cookies consent gdpr popup modal overlay newsletter pager pagination paywall".split()
)
DOUBTFUL_WORDS = frozenset(
    "banner aside footer masthead topbar header reply replies respond discussion notice notices alert subscribe subscription signup login "
    "share sharing social related recommended recommendations trending teaser widget widgets tags toolbar search form hidden survey".split()
)
CONTENT_WORDS = frozenset("article content post entry story main body text maincontent articlebody".split())


def _attributes(raw: str) -> dict[str, str]:
    return {m[1].lower(): m[2] or m[3] or m[4] or "" for m in _ATTR.finditer(raw)} if "=" in raw else {}


def _named(attrs: dict[str, str]) -> list[str]:
    return re.split(r"[^a-z0-9]+", f"{attrs.get('class', '')} {attrs.get('id', '')}".lower())


def _verdict(tag: str, attrs: dict[str, str], inside: bool, raw: str) -> str:
    """'drop', 'doubt' or '' for an element; ``inside`` a declared article."""
    if tag in DROPPED_TAGS:
        return "drop"
    if tag == "header":  # an article's own header holds its headline
        return "" if inside else "drop"
    if not raw or tag in ("html", "body"):
        return ""
    if attrs.get("role", "").lower() in DROPPED_ROLES or attrs.get("aria-hidden", "") == "true" or "display:none" in attrs.get("style", "").replace(" ", "").lower():
        return "drop"
    if re.search(r"\shidden(?=\s|$)", " " + re.sub(r"""=\s*("[^"]*"|'[^']*')""", "", raw)):
        return "drop"
    words = _named(attrs)
    if tag in ("article", "main"):
        return "drop" if any(w in ("comment", "comments", "reply", "teaser", "promo", "ad", "related") for w in words) else ""
    if any(w in DROPPED_WORDS for w in words):
        return "drop"
    if any(w in DOUBTFUL_WORDS for w in words):
        return "doubt" if inside else "drop"
    return ""


class Page:
    """A page as a tree of containers, numbered in the order of their start; node 0 is the page.

    ``kids`` of a node: (sign, block or None, node or None) of its tags, texts and containers;
    ``blocks``: (text, node) in page order; ``last``: the last node inside each.
    """

    def __init__(self, html: str):
        self.signs, self.tags, self.words, self.parents = [""], [""], [()], [0]
        self.dropped, self.doubtful, self.inside = [False], [False], [False]
        self.kids: list[list] = [[]]
        self.last = [0]
        self.blocks: list[tuple[str, int]] = []
        self.linked: list[int] = []  # characters of each block that stand in links
        self._text: list[str] = []
        self._links = self._in_link = 0
        self._stack = [0]
        self._open_tags: Counter = Counter()
        self._read(html)
        while self._stack:
            self.last[self._stack.pop()] = len(self.signs) - 1
        self._settle()

    def _settle(self) -> None:
        """Doubtful parts go where most of their text is in links, and all parts of dropped ones with them."""
        n = len(self.signs)
        chars, links = [0] * n, [0] * n
        for (text, node), linked in zip(self.blocks, self.linked, strict=True):
            chars[node] += len(text)
            links[node] += linked
        chars, links = list(accumulate(chars, initial=0)), list(accumulate(links, initial=0))
        for k in range(1, n):
            if self.dropped[self.parents[k]]:
                self.dropped[k] = True
            elif self.doubtful[k]:
                all_, in_links = chars[self.last[k] + 1] - chars[k], links[self.last[k] + 1] - links[k]
                self.dropped[k] = in_links >= LINKS * all_

    def _flush(self) -> None:
        text = _SPACE.sub(" ", "".join(self._text)).strip()
        if text:
            node = self._stack[-1]
            self.kids[node].append(("#", len(self.blocks), None))
            self.blocks.append((text, node))
            self.linked.append(min(self._links, len(text)))
        self._text, self._links = [], 0

    def _add(self, raw: str) -> None:
        if raw:
            text = unescape(raw)
            self._text.append(text)
            if self._in_link:
                self._links += len(text.strip())

    def _read(self, html: str) -> None:
        at, n = 0, len(html)
        while at < n:
            m = _TOKEN.search(html, at)
            if m is None:
                self._add(html[at:])
                break
            self._add(html[at : m.start()])
            at = m.end()
            if m[2] is None:
                continue
            tag = m[2].lower()
            if m[1]:
                self._close(tag)
                continue
            if tag in RAW:  # their content is no text of the page
                end = _raw_end(tag).search(html, at)
                at = end.end() if end else n
                continue
            self._open(tag, m[3])
        self._flush()

    def _open(self, tag: str, raw: str) -> None:
        if tag in BLOCK:
            self._flush()
        elif tag == "br":
            self._text.append(" ")
        if tag in VOID:
            return
        if tag == "a":
            self._in_link += 1
        here = self._stack[-1]
        attrs = _attributes(raw)
        inside = self.inside[here]
        verdict = _verdict(tag, attrs, inside, raw)
        sign = f"<{tag}.{attrs['class']}" if attrs.get("class") else f"<{tag}"
        if tag in CONTAINER or verdict == "drop" and not raw.endswith("/"):
            node = len(self.signs)
            self.kids[here].append((sign, None, node))
            self.signs.append(sign)
            self.tags.append(tag)
            self.words.append(tuple(filter(None, _named(attrs))) if raw else ())
            self.parents.append(here)
            self.dropped.append(verdict == "drop")
            self.doubtful.append(verdict == "doubt")
            self.inside.append(inside or tag in ("article", "main"))
            self.kids.append([])
            self.last.append(node)
            self._stack.append(node)
            self._open_tags[tag] += 1
        elif tag in BLOCK:
            self.kids[here].append((sign, None, None))

    def _close(self, tag: str) -> None:
        if tag in BLOCK:
            self._flush()
        if tag == "a":
            self._in_link = max(0, self._in_link - 1)
        while self._open_tags[tag]:
            self._flush()
            node = self._stack.pop()
            self.last[node] = len(self.signs) - 1
            self._open_tags[self.tags[node]] -= 1
            if self.tags[node] == tag:
                return

    def under(self, nodes: list[int], without: set[int] = frozenset()) -> list[str]:
        """The texts inside the nodes, in page order, but dropped ones and the blocks ``without``."""
        spans = sorted((k, self.last[k]) for k in nodes)
        out, at = [], 0
        for k, (text, node) in enumerate(self.blocks):  # blocks of a node may follow those of its parts
            if not self.dropped[node] and k not in without and any(a <= node <= b for a, b in (spans if len(spans) < 8 else _spans_near(spans, node))):
                out.append(text)
        del at
        return out

    def mass(self, wanted) -> int | None:
        """The wanted container with the most text; None without any."""
        chars = [0] * len(self.signs)
        for text, node in self.blocks:
            if not self.dropped[node]:
                chars[node] += len(text)
        run = list(accumulate(chars, initial=0))
        found = [(run[self.last[k] + 1] - run[k], -k) for k in range(1, len(self.signs)) if wanted(self.tags[k], self.words[k])]
        best = max(found, default=(0, 0))
        return -best[1] if best[0] else None


def _spans_near(spans: list[tuple[int, int]], node: int) -> list[tuple[int, int]]:
    from bisect import bisect_right

    k = bisect_right(spans, (node, 1 << 60))
    return spans[max(0, k - 1) : k]


_ends: dict[str, re.Pattern] = {}


def _raw_end(tag: str) -> re.Pattern:
    if tag not in _ends:
        _ends[tag] = re.compile(rf"</{re.escape(tag)}\s*>", re.I)
    return _ends[tag]


def fold(signs: list, members: list) -> tuple[list, list, list]:
    """A sequence with adjacent equal groups as one: signs, whether each is repeated, and the members of each."""
    repeated = [False] * len(signs)
    members = [[m] for m in members]
    changed = True
    while changed:
        changed = False
        for size in range(1, min(LONGEST_GROUP, len(signs) // 2) + 1):
            if not any(signs[k] == signs[k + size] for k in range(len(signs) - size)):
                continue
            out_s, out_r, out_m, k = [], [], [], 0
            while k < len(signs):
                end = k + size
                if end + size <= len(signs) and signs[k] == signs[end] and signs[k:end] == signs[end : end + size]:
                    group = [list(m) for m in members[k:end]]
                    while signs[end : end + size] == signs[k : k + size]:
                        for own, more in zip(group, members[end : end + size], strict=True):
                            own.extend(more)
                        end += size
                    out_s += signs[k : k + size]
                    out_r += [True] * size
                    out_m += group
                    k = end
                    changed = True
                else:
                    out_s.append(signs[k])
                    out_r.append(repeated[k])
                    out_m.append(members[k])
                    k += 1
            signs, repeated, members = out_s, out_r, out_m
    return signs, repeated, members


def align(mine: list, theirs: list) -> list[tuple[int | None, int | None]]:
    """Pairs of places with equal signs, and the places of one side alone, in order."""
    if mine == theirs:
        return [(k, k) for k in range(len(mine))]
    if len(mine) * len(theirs) > LONG_MATCH:
        places: dict = {}
        for k, x in enumerate(mine):
            places.setdefault(x, []).append(k)
        taken = {x: iter(v) for x, v in places.items()}
        partner = [next(taken[x], None) if x in taken else None for x in theirs]
        used = {k for k in partner if k is not None}
        return [(k, None) for k in range(len(mine)) if k not in used] + [(p, k) for k, p in enumerate(partner)]
    out: list[tuple[int | None, int | None]] = []
    for op, a, b, c, d in SequenceMatcher(None, mine, theirs, autojunk=False).get_opcodes():
        if op == "equal":
            out += zip(range(a, b), range(c, d), strict=True)
        else:
            out += [(k, None) for k in range(a, b)] + [(None, k) for k in range(c, d)]
    return out


class Wrapper:
    """A host's union-free expression: a tree whose nodes are items with a sign.

    ``seen`` times an item stood in ``runs`` runs of its parent (fewer: it is optional);
    ``repeated``: in a repeated group; ``texts``: on how many of the ``held`` pages that have
    a container one of its slots had each text.
    """

    def __init__(self, pages: list[Page]):
        self.signs, self.parents, self.kids = [""], [0], [[]]
        self.seen, self.runs, self.repeated = [0], [0], [False]
        self.texts: list[Counter] = [Counter()]
        self.held, self.mass, self.dropped, self.declared = [0], [0], [False], [0]
        self.n_pages, self.kinds = 0, set()
        for page in pages:
            self._learn(page)
        self._settle()

    def _settle(self) -> None:
        """Tell the template's own texts and the region by the counts."""
        varied = len(self.kinds) >= MIN_PAGES
        # the texts of a container's slots that nearly all pages with the container have, in whichever slot
        least = [max(MIN_PAGES, FIXED * held) for held in self.held]
        self.fixed = [sorted(t for t, n in texts.items() if varied and n >= need) for texts, need in zip(self.texts, least, strict=True)]
        self.region = self._region()

    def _item(self, sign: str, parent: int) -> int:
        self.signs.append(sign)
        self.parents.append(parent)
        for column, value in ((self.kids, []), (self.seen, 0), (self.runs, 0), (self.repeated, False), (self.texts, Counter()), (self.held, 0), (self.mass, 0), (self.dropped, False), (self.declared, 0)):
            column.append(value)
        return len(self.signs) - 1

    def _learn(self, page: Page) -> None:
        self.n_pages += 1
        if len(self.kinds) < MIN_PAGES:
            self.kinds.add(xxhash.xxh3_64_intdigest("\0".join(t for t, _ in page.blocks).encode()))
        shown: set = set()
        work = [(0, 0)]
        while work:
            at, node = work.pop()
            self.runs[at] += 1
            if at not in shown:
                shown.add(at)
                self.held[at] += 1
            self.dropped[at] |= page.dropped[node]
            self.declared[at] += page.tags[node] in ("article", "main") and not page.dropped[node]
            signs, repeated, members = fold([k[0] for k in page.kids[node]], page.kids[node])
            kids = []
            for mine, theirs in align([self.signs[k] for k in self.kids[at]], signs):
                item = self.kids[at][mine] if mine is not None else self._item(signs[theirs], at)
                kids.append(item)
                if theirs is None:
                    continue
                self.seen[item] += 1
                self.repeated[item] |= repeated[theirs]
                for _, block, inner in members[theirs]:
                    if block is not None:
                        text = page.blocks[block][0]
                        if not page.dropped[node]:
                            self.mass[at] += len(text)
                        if (at, text) not in shown:
                            shown.add((at, text))
                            self.texts[at][text] += 1
                    elif inner is not None:
                        work.append((item, inner))
            self.kids[at] = kids

    def state(self) -> bytes:
        """The expression with its counts, and of the texts those that may be the template's own: nearly all pages of this part have them."""
        own = [Counter({t: n for t, n in texts.items() if n >= FIXED * held}) for texts, held in zip(self.texts, self.held, strict=True)]
        return pickle.dumps(self.__dict__ | {"texts": own})

    @classmethod
    def of_state(cls, raw: bytes) -> Wrapper:
        made = cls.__new__(cls)
        made.__dict__.update(pickle.loads(raw))
        return made

    def merge(self, other: Wrapper) -> None:
        """Align another part's expression with this one and add its counts."""
        self.n_pages += other.n_pages
        self.kinds |= set(sorted(other.kinds)[:MIN_PAGES])
        work = [(0, 0)]
        while work:
            at, node = work.pop()
            for mine, theirs in ((self.runs, other.runs), (self.held, other.held), (self.mass, other.mass), (self.declared, other.declared)):
                mine[at] += theirs[node]
            self.dropped[at] |= other.dropped[node]
            self.texts[at].update(other.texts[node])
            kids = []
            for mine, theirs in align([self.signs[k] for k in self.kids[at]], [other.signs[k] for k in other.kids[node]]):
                inner = None if theirs is None else other.kids[node][theirs]
                item = self.kids[at][mine] if mine is not None else self._item(other.signs[inner], at)
                kids.append(item)
                if inner is not None:
                    self.seen[item] += other.seen[inner]
                    self.repeated[item] |= other.repeated[inner]
                    work.append((item, inner))
            self.kids[at] = kids

    def tally(self, page: Page, held: Counter, mass: Counter, texts: Counter) -> None:
        """Add what a page has at the items of the finished expression: containers, text, and known texts."""
        shown: set = set()
        work = [(0, 0)]
        while work:
            at, node = work.pop()
            if at not in shown:
                shown.add(at)
                held[at] += 1
            signs, _, members = fold([k[0] for k in page.kids[node]], page.kids[node])
            for mine, theirs in align([self.signs[k] for k in self.kids[at]], signs):
                if mine is None or theirs is None:
                    continue
                for _, block, inner in members[theirs]:
                    if block is not None:
                        text = page.blocks[block][0]
                        if not page.dropped[node]:
                            mass[at] += len(text)
                        if text in self.texts[at] and (at, text) not in shown:
                            shown.add((at, text))
                            texts[at, text] += 1
                    elif inner is not None:
                        work.append((self.kids[at][mine], inner))

    def settle(self, tallies: list[tuple[Counter, Counter, Counter]]) -> None:
        """Take the counts of all pages in place of those that parts had, and tell texts and region by them."""
        held, mass, texts = (sum((t[k] for t in tallies), Counter()) for k in range(3))
        n = len(self.signs)
        self.held, self.mass, self.texts = [held[k] for k in range(n)], [mass[k] for k in range(n)], [Counter() for _ in range(n)]
        for (at, text), count in texts.items():
            self.texts[at][text] = count
        self._settle()

    def _region(self) -> int:
        """The item that holds the content; -1 for none."""
        n = len(self.signs)
        mass = [max(0, self.mass[k] - sum(len(t) * self.texts[k][t] for t in self.fixed[k])) for k in range(n)]
        for k in range(n - 1, 0, -1):  # items are made after their parents
            mass[self.parents[k]] += mass[k]
        declared = [k for k in range(1, n) if 2 * self.declared[k] > self.runs[k] and not self.dropped[k] and not self.repeated[k]]
        best = max(declared, key=lambda k: (mass[k], -k), default=0)
        if best and mass[best] >= DECLARED * mass[0]:
            return best
        at = 0
        while True:
            inner = [k for k in self.kids[at] if self.signs[k].split(".")[0][1:] in CONTAINER and not self.dropped[k] and not self.repeated[k] and mass[0] and mass[k] >= MOST * mass[0]]
            if not inner:
                break
            at = max(inner, key=lambda k: mass[k])
        return at if at and self.signs[at] not in ("<html", "<body") else -1

    def to_json(self) -> str:
        """The expression in page order: sign, parent, optional, repeated, and the template's own texts."""
        order, work = [], [0]
        while work:
            at = work.pop()
            order.append(at)
            work.extend(reversed(self.kids[at]))
        place = {k: j for j, k in enumerate(order)}
        items = [[self.signs[k], place[self.parents[k]], int(self.seen[k] < self.runs[self.parents[k]]), int(self.repeated[k]), self.fixed[k]] for k in order]
        return json.dumps({"items": items, "region": place.get(self.region, -1)}, ensure_ascii=False)


class Expression:
    """A wrapper read back, for matching pages with it."""

    def __init__(self, raw: str):
        got = json.loads(raw)
        items = got["items"]
        self.signs = [x[0] for x in items]
        self.fixed = [frozenset(x[4]) for x in items]
        self.kids: list[list[int]] = [[] for _ in items]
        for k, x in enumerate(items[1:], 1):
            self.kids[x[1]].append(k)
        self.region = got["region"]
        self.path: set[int] = set()
        at = self.region
        while at > 0:
            self.path.add(at)
            at = items[at][1]
        self.has_fixed = any(self.fixed)

    def content(self, page: Page) -> tuple[list[int], set[int]]:
        """The page's containers that match the region, and its blocks that are the template's own text."""
        found: list[int] = []
        own: set[int] = set()
        work = [(0, 0, self.region < 0)]
        while work:
            at, node, inside = work.pop()
            if inside and not self.has_fixed:
                continue
            signs, _, members = fold([k[0] for k in page.kids[node]], page.kids[node])
            for mine, theirs in align([self.signs[k] for k in self.kids[at]], signs):
                if mine is None or theirs is None:
                    continue
                item = self.kids[at][mine]
                for _, block, inner in members[theirs]:
                    if inner is not None and (inside or item in self.path):
                        if item == self.region:
                            found.append(inner)
                        work.append((item, inner, inside or item == self.region))
                    elif block is not None and inside and page.blocks[block][0] in self.fixed[at]:
                        own.add(block)
        return found, own


def main_text(html: str | None, wrapper: Expression | None = None) -> str:
    """The main text of one page, by its host's expression where there is one."""
    if not html:
        return ""
    page = Page(html)
    found: list[int] = []
    own: set[int] = set()
    if wrapper is not None:
        found, own = wrapper.content(page)
    if not found:
        region = page.mass(lambda tag, _: tag == "article")
        if region is None:
            region = page.mass(lambda tag, _: tag == "main")
        if region is None:
            region = page.mass(lambda _, words: bool(CONTENT_WORDS & set(words)))
        found = [region or 0]
    return "\n\n".join(page.under(found, own))


def host_of(url: str | None) -> str:
    try:
        return (urlsplit(url or "").hostname or "").lower()
    except ValueError:
        return ""


def infer_wrappers(pages: DataFrame, part: int = PART, max_sent: int = MAX_SENT) -> DataFrame:
    """host, wrapper (JSON) of every host with at least MIN_PAGES pages, by all of them."""
    from sigrules.plans.storage import materialize

    def pack(batch):
        press = zstandard.ZstdCompressor(level=1)
        hosts, ranks, packed = [], [], []
        for url, html in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            raw = (html.as_py() or "").encode()
            hosts.append(host_of(url))
            ranks.append(xxhash.xxh3_64_intdigest(raw, seed=xxhash.xxh32_intdigest(url or "")) >> 1)
            packed.append(press.compress(raw))
        yield pa.RecordBatch.from_arrays([pa.array(hosts, pa.string()), pa.array(ranks, pa.int64()), pa.array(packed, pa.binary())], ["host", "rank", "page"])

    def page_of(packed: bytes) -> Page:
        return Page(zstandard.decompress(packed).decode())

    def learn(batches):
        at = wrapper = None

        def done():
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip((*at, wrapper.state()), (pa.string(), pa.int64(), pa.binary()), strict=True)], ["host", "part", "state"])

        for batch in batches:
            for host, no, packed in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                if (host, no) != at:
                    if wrapper is not None:
                        yield done()
                    at, wrapper = (host, no), Wrapper([])
                wrapper._learn(page_of(packed.as_py()))
        if wrapper is not None:
            yield done()

    def join_parts(batches):
        for batch in batches:
            for host, parts in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                first, *more = (Wrapper.of_state(p["state"]) for p in parts)
                for other in more:
                    first.merge(other)
                if first.n_pages >= MIN_PAGES:
                    first.texts = [Counter(dict.fromkeys(t, 0)) for t in first.texts]
                    yield pa.RecordBatch.from_arrays([pa.array([host], pa.string()), pa.array([pickle.dumps(first.__dict__)], pa.binary())], ["host", "state"])

    def count(batches):
        known: dict[str, tuple] = {}

        def flush():
            rows = [(host, pickle.dumps(tallies)) for host, (_, tallies) in known.items()]
            known.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.string(), pa.binary()), strict=True)], ["host", "tally"])

        for batch in batches:
            for host, packed, raw in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
                if host not in known:
                    if len(known) > 2000:
                        yield flush()
                    known[host] = Wrapper.of_state(raw.as_py()), tuple(Counter() for _ in range(3))
                wrapper, tallies = known[host]
                wrapper.tally(page_of(packed.as_py()), *tallies)
        if known:
            yield flush()

    def finish(batches):
        for batch in batches:
            found = []
            for raw, tallies in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                wrapper = Wrapper.of_state(raw)
                wrapper.settle([pickle.loads(t) for t in tallies])
                found.append(wrapper.to_json())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.string())], ["host", "wrapper"])

    def hosts(batch):
        yield pa.RecordBatch.from_arrays([pa.array([host_of(u) for u in batch.column(0).to_pylist()], pa.string())], ["host"])

    sizes = arrow_map(pages.select("url"), hosts, "host string").groupBy("host").agg(F.ceil(F.count(F.lit(1)) / part).alias("parts"))
    sizes = materialize(sizes, "html-hosts")
    few = sizes.count() <= MAX_HOSTS  # sent to all tasks then: pages travel once, to their parts
    packed = arrow_map(pages.select("url", "html"), pack, "host string, rank long, page binary")
    dealt = packed.join(F.broadcast(sizes) if few else sizes, "host").select("host", F.pmod("rank", F.col("parts")).alias("part"), "rank", "page")
    ordered = dealt.repartition("host", "part").sortWithinPartitions("host", "part", "rank", "page").select("host", "part", "page")
    states = materialize(ordered.mapInArrow(learn, "host string, part long, state binary"), "html-parts", settle=True)
    each = states.groupBy("host").agg(F.sort_array(F.collect_list(F.struct("part", "state"))).alias("states"))  # a state for some `part` pages
    merged = materialize(each.mapInArrow(join_parts, "host string, state binary"), "html-merged")
    size = merged.agg(F.sum(F.octet_length("host") + F.octet_length("state"))).first()[0] or 0
    counted = packed.join(F.broadcast(merged) if size <= max_sent else merged, "host").select("host", "page", "state").mapInArrow(count, "host string, tally binary")
    tallies = counted.groupBy("host").agg(F.collect_list("tally").alias("tallies"))
    return merged.join(tallies, "host").select("host", "state", "tallies").mapInArrow(finish, "host string, wrapper string")


def extract(pages: DataFrame, part: int = PART, max_sent: int = MAX_SENT) -> DataFrame:
    """page_id, url, text and n_chars of every page."""
    from sigrules.plans.storage import materialize

    spark = pages.sparkSession
    wrappers = materialize(infer_wrappers(pages, part, max_sent), "html-wrappers")
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html")
    schema = "page_id long, url string, text string, n_chars long"

    def out(batch, found):
        texts = [main_text(html.as_py(), w) for html, w in zip(batch.column(2), found, strict=True)]
        return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    size = wrappers.agg(F.sum(F.octet_length("host") + F.octet_length("wrapper"))).first()[0] or 0
    if size <= max_sent:
        shared = spark.sparkContext.broadcast({r["host"]: r["wrapper"] for r in wrappers.toLocalIterator()})

        def apply(batches):
            known: dict[str, Expression | None] = {}

            def of(url: str | None) -> Expression | None:
                host = host_of(url)
                if host not in known:
                    raw = shared.value.get(host)
                    known[host] = Expression(raw) if raw is not None else None
                return known[host]

            for batch in batches:
                yield out(batch, [of(u) for u in batch.column(1).to_pylist()])

        return rows.mapInArrow(apply, schema)

    def placed(batch):
        hosts = [host_of(u) for u in batch.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(hosts, pa.string())], ["page_id", "url", "html", "host"])

    def joined(batches):
        known: dict[str, Expression] = {}
        for batch in batches:
            found = []
            for raw in batch.column(3).to_pylist():
                if raw is not None and raw not in known:
                    if len(known) > 100:
                        known.clear()
                    known[raw] = Expression(raw)
                found.append(known.get(raw))
            yield out(batch, found)

    # a host's pages are dealt over several tasks, each of which gets its wrapper
    salted = arrow_map(rows, placed, "page_id long, url string, html string, host string").withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int"))
    each = wrappers.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return salted.join(each, ["host", "salt"], "left").select("page_id", "url", "html", "wrapper").mapInArrow(joined, schema)
