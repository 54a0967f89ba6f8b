"""Main text of web pages by equivalence classes of tokens, per host (operator 6).

A page is a sequence of tokens: its elements, told apart by a hash of their path of tags and classes, and its text blocks.
Over the distinct pages of a host, tokens with one and the same occurrence vector (how often they stand on each page) are a
class. A class is valid if it is frequent, has at least two tokens, and repeats them in one order on every page; classes that
cross each other on a page aren't both valid, so the valid ones nest. Together they are the host's template; what lies
between their tokens are the slots. The article is in the innermost template element whose slots hold most of the text that
changes from page to page (the page's own article or main element around it, if that is of the template too). Pages of a
host without a template go by their own article or main element, else by their body.
"""

from __future__ import annotations

import html as _html
import math
import re
from bisect import bisect_left
from collections import defaultdict
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import discard, stored

# Names of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe xmp template noembed noframes".split())
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split()
)
DROPPED_TAGS = frozenset("head nav footer aside form script style noscript template svg iframe button select option textarea dialog menu canvas audio video map applet title fieldset label".split())
DROPPED_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alertdialog alert menu menubar toolbar status tooltip".split())
DROPPED_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices alert "
    "sidebar side aside widget widgets menu menus navbar nav navigation breadcrumb breadcrumbs pager pagination share sharing social related recommended recommendations "
    "comment comments disqus respond reply replies newsletter subscribe subscription signup login search popup modal overlay footer header masthead copyright toolbar "
    "skip hidden toc "
    "cookienotice cookiebanner cookieconsent cookiebar gdprbanner consentbanner adbanner adcontainer adslot adunit adbox advertbox sponsoredcontent promobox "
    "sitenav mainnav topnav subnav mainmenu topmenu sitemenu navmenu navigationmenu siteheader sitefooter pageheader pagefooter pagefoot topbar leftsidebar rightsidebar "
    "sharebar sharebuttons sharelinks socialshare socialsharing sociallinks socialmedia socialbuttons relatedposts relatedarticles relatedlinks relatedcontent "
    "commentlist commentform commentssection commentsarea newslettersignup newsletterform subscribeform searchform searchbox loginform skiplink backtotop".split()
)
#: A class never drops these.
UNDROPPED = frozenset("article main body html h1 h2 h3 h4 h5 h6".split())
MAIN_WORDS = frozenset("article content main post entry story maincontent articlebody postbody entrycontent postcontent".split())

_TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([A-Za-z][^\s/>]*)([^<>"']*(?:"[^"]*"[^<>"']*|'[^']*'[^<>"']*)*)>""", re.S)
_ATTR = re.compile(r"""([^\s=/"'>]+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""")
_DIGITS = re.compile(r"\d+")
#: The whole page is no slot, nor is an element that holds a single block.
NO_SLOT = frozenset("html body p pre li dd dt td th h1 h2 h3 h4 h5 h6 blockquote figcaption caption summary legend".split())
#: Share of a host's text that must change from page to page for a template to be deduced.
SAME = 0.2
_HELD = 30_000
_SALTS = 16


class _Element:
    """hard: dropped for good; soft: the nearest element, itself included, that only a class or id drops; path: hash of all
    levels; at: place among the page's tokens."""

    __slots__ = ("name", "path", "parent", "depth", "holder", "hard", "soft", "main", "at")

    def __init__(self, name, path, parent, hard, soft, main):
        self.name, self.path, self.parent, self.hard, self.main, self.at = name, path, parent, hard, main, -1
        self.depth = parent.depth + 1 if parent else 0
        self.soft = self if soft else parent and parent.soft
        self.holder = self if name in BLOCK or not parent else parent.holder


def _attributes(raw: str) -> dict[str, str]:
    return {m[1].lower(): m[2] or m[3] or m[4] or "" for m in _ATTR.finditer(raw)}


def _open(parent: _Element, name: str, raw: str) -> _Element:
    sign, hard, soft, main = name, name in DROPPED_TAGS, False, name in ("article", "main")
    if name == "header" and not parent.main:
        hard = True
    if raw and not raw.isspace():
        attrs = _attributes(raw)
        label = " ".join(x for x in (attrs.get("class", ""), attrs.get("id", "")) if x)
        if label:
            names = {re.sub("[-_]", "", x) for x in label.lower().split()}
            soft = name not in UNDROPPED and bool(names & DROPPED_WORDS) and not (name in ("h1", "p") and parent.main and not names & {"ad", "ads", "comment", "comments", "notice"})
            main |= bool(names & MAIN_WORDS)
            sign = f"{name}.{_DIGITS.sub('', label.lower())}"
        role = attrs.get("role", "").lower()
        hard |= role in DROPPED_ROLES or attrs.get("aria-hidden", "").lower() == "true" or "hidden" in raw.lower().split() or bool(re.search(r"display\s*:\s*none", attrs.get("style", ""), re.I))
        main |= role == "main" or attrs.get("itemprop", "").lower() == "articlebody"
    path = xxhash.xxh64_intdigest(f"{parent.path}/{sign}".encode("utf-8", "surrogatepass"))
    return _Element(name, path, parent, hard or parent.hard, soft, main or parent.main)


def walk(html: str):
    """Yields ("open", element) and ("block", element, text): the blocks of a page in order, with the element they lie in."""
    root = _Element("", 0, None, False, False, False)
    stack, pieces, held = [root], [], root
    opened: dict[str, int] = defaultdict(int)  # elements of each name on the stack
    at, end = 0, len(html)

    def flush():
        text = " ".join("".join(pieces).split())
        pieces.clear()
        return text

    def close(k):
        for e in stack[k:]:
            opened[e.name] -= 1
        del stack[k:]

    while at < end:
        m = _TAG.search(html, at)
        stop = m.start() if m else end
        if stop > at:
            text, top = html[at:stop], stack[-1]
            holder = top.holder
            if holder.hard or not top.hard and top.soft is holder.soft:  # else an inline element that is dropped out of its block
                if not pieces:
                    held = holder
                pieces.append(_html.unescape(text) if "&" in text else text)
        if not m:
            break
        at = m.end()
        name = m[2]
        if not name:
            continue
        name = name.lower()
        if name == "br":
            pieces.append(" ")
            continue
        closing = bool(m[1])
        block = name in BLOCK
        if not closing:
            if block:
                if text := flush():
                    yield ("block", held, text)
                _implied(stack, opened, close, name)
            inner = _open(stack[-1], name, m[3])
            if name in RAW:
                raw_end = re.compile(rf"</{re.escape(name)}\b[^>]*>", re.I).search(html, at)
                yield ("open", inner)
                at = raw_end.end() if raw_end else end
                continue
            yield ("open", inner)
            if name not in VOID:
                stack.append(inner)
                opened[name] += 1
        else:
            for k in () if not opened[name] else range(len(stack) - 1, 0, -1):
                if stack[k].name == name:
                    if block and (text := flush()):
                        yield ("block", held, text)
                    close(k)
                    break
                if not block and stack[k].name in BLOCK:
                    break  # an inline end tag doesn't close blocks
            else:
                if block and (text := flush()):
                    yield ("block", held, text)
    if text := flush():
        yield ("block", held, text)


_CLOSES = {"li": ("li", ("ul", "ol", "menu")), "dd": ("dd dt", ("dl",)), "dt": ("dd dt", ("dl",)), "tr": ("tr td th", ("table",)), "td": ("td th", ("tr", "table")), "th": ("td th", ("tr", "table")), "option": ("option", ("select",))}


def _implied(stack: list[_Element], opened: dict[str, int], close, name: str) -> None:
    """End tags that HTML lets authors leave out."""
    holder = stack[-1].holder
    if holder.name == "p":
        close(holder.depth)
    if name in _CLOSES:
        ends, limit = _CLOSES[name]
        ends = ends.split()
        for k in range(len(stack) - 1, 0, -1) if any(opened[x] for x in ends) else ():
            if stack[k].name in ends:
                close(k)
                break
            if stack[k].name in limit:
                break


def page_events(html: str) -> list[tuple[_Element, str | None, bool]]:
    """The tokens of a page in order: (element, None, False) where one opens, (element it lies in, text, kept) for a block.

    What a class or id drops stays if it holds most of the page's text, or the page's only article or main.
    """
    events: list = []
    for what, e, *text in walk(html):
        if what == "open":
            e.at = len(events)
        events.append((e, text[0] if text else None))
    blocks = [x for x in events if x[1] is not None]
    total, only = 0, True
    held: dict[_Element, int] = defaultdict(int)
    holds = set()
    for e, text in blocks:
        if not e.hard:
            total += len(text)
            only &= not (e.main and e.soft is None)
            if e.soft is not None:
                held[e.soft] += len(text)
                if e.main and not e.soft.main:  # the article starts inside: a dropped part of an article isn't its holder
                    holds.add(e.soft)
    lifted = set()
    if held:
        for x in sorted(held.keys() | {y for x in held for y in _outer(x)}, key=lambda x: -x.depth):
            outer = x.parent.soft
            if outer is not None:
                held[outer] += held[x]
                if x in holds and not outer.main:
                    holds.add(outer)
        lifted = {x for x, n in held.items() if 2 * n > total or only and x in holds}
        kept: dict[_Element, bool] = {}
        for x in sorted(held, key=lambda x: x.depth):
            kept[x] = x in lifted and (x.parent.soft is None or kept[x.parent.soft])
    return [(e, text, text is not None and not e.hard and (e.soft is None or kept[e.soft])) for e, text in events]


def _outer(x: _Element):
    """The class-dropped elements around one."""
    while (x := x.parent.soft) is not None:
        yield x


def host_of(url: str | None) -> str:
    if not url or "://" not in url:
        return ""
    return re.split(r"[/?#]", url.split("://", 1)[1], maxsplit=1)[0].lower()


def _rows(batches):
    """Rows of Arrow batches as Python values, a few at a time."""
    for batch in batches:
        for at in range(0, batch.num_rows, 64):
            part = batch.slice(at, 64)
            yield from zip(*(c.to_pylist() for c in part.columns))


# what is said of a token of a page
BLOCK_TOKEN, KEPT, MAIN, LEAF = 1, 2, 4, 8


@dataclass
class Page:
    """A page's tokens in order: their hashes, the place of the element they lie in (-1: none), flags; the texts of blocks."""

    token: np.ndarray
    parent: np.ndarray
    flags: np.ndarray
    texts: list  # or their lengths only, where nothing else is needed

    @classmethod
    def read(cls, html: str | None) -> "Page":
        events = page_events(html or "")
        token, parent, flags = (np.zeros(len(events), t) for t in (np.uint64, np.int32, np.uint8))
        texts = []
        for i, (e, text, kept) in enumerate(events):
            flag = MAIN if e.main else 0
            if text is None:
                token[i], parent[i] = e.path, e.parent.at
                flag |= LEAF if e.name in NO_SLOT else 0
            else:
                token[i], parent[i] = xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass"), e.path & 0xFFFFFFFF), e.at
                flag |= BLOCK_TOKEN | (KEPT if kept else 0)
                texts.append(text)
            flags[i] = flag
        return cls(token.view(np.int64), parent, flags, texts)

    def body(self) -> int:
        """A hash of the blocks: pages that share it are copies."""
        h = xxhash.xxh64()
        for x in self.texts:
            h.update(x.encode("utf-8", "surrogatepass") + b"\n")
        return int(np.uint64(h.intdigest()).view(np.int64))

    def lengths(self) -> np.ndarray:
        """Kept characters of each block, and of all blocks within each element."""
        out = np.zeros(len(self.token), np.int64)
        blocks = np.flatnonzero(self.flags & BLOCK_TOKEN)
        out[blocks] = [x if isinstance(x, int) else len(x) for x in self.texts]
        out[self.flags & (BLOCK_TOKEN | KEPT) == BLOCK_TOKEN] = 0
        for i in range(len(out) - 1, -1, -1):  # an element opens before what lies in it
            if out[i] and self.parent[i] >= 0:
                out[self.parent[i]] += out[i]
        return out


@dataclass(frozen=True)
class Template:
    """holder: the token of the element whose slots hold the article; fixed: texts of the template."""

    holder: int | None = None
    fixed: frozenset = frozenset()


def article(page: Page, template: Template = Template()) -> str:
    """The blocks of the page's article, one per line.

    Those in the template's holder, less its fixed texts (and only the ones of an article or main element inside, where that has
    half of them); on a page without the holder those of its own article or main; else the body's, less fixed texts
    unless that leaves nothing.
    """
    marked, slotted, rest, whole = [], [], [], []
    inside = np.zeros(len(page.token) + 1, bool)  # the last is the outside of all
    texts = iter(page.texts)
    for i, (tok, parent, flags) in enumerate(zip(page.token.tolist(), page.parent.tolist(), page.flags.tolist())):
        if not flags & BLOCK_TOKEN:
            inside[i] = inside[parent] or tok == template.holder
            continue
        text = next(texts)
        if not flags & KEPT:
            continue
        whole.append(text)
        if flags & MAIN:
            marked.append(text)
        if tok not in template.fixed:
            rest.append(text)
            if inside[parent]:
                slotted.append((text, flags & MAIN))
    if slotted:
        own = [x for x, m in slotted if m]
        return "\n".join(own if 2 * sum(map(len, own)) >= sum(len(x) for x, _ in slotted) else [x for x, _ in slotted])
    return "\n".join(marked or rest or whole)


def main_text(html: str | None, template: Template = Template()) -> str:
    return article(Page.read(html), template)


READ = "key long, page_id long, url string, host string, body long, token array<long>, parent array<int>, flags binary, texts array<string>, lengths array<int>"


def read_pages(rows: DataFrame) -> DataFrame:
    """Pages (page_id, url, html) as tokens; key tells rows apart."""

    def run(batches):
        from pyspark import TaskContext

        key = TaskContext.get().partitionId() << 33
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part = batch.slice(at, 64)
                pages = [Page.read(h) for h in part.column(2).to_pylist()]
                n = part.num_rows
                columns = [
                    pa.array(np.arange(key, key + n)),
                    part.column(0),
                    part.column(1),
                    pa.array([host_of(u) for u in part.column(1).to_pylist()], pa.string()),
                    pa.array([p.body() for p in pages], pa.int64()),
                    pa.array([p.token for p in pages], pa.list_(pa.int64())),
                    pa.array([p.parent for p in pages], pa.list_(pa.int32())),
                    pa.array([p.flags.tobytes() for p in pages], pa.binary()),
                    pa.array([p.texts for p in pages], pa.list_(pa.string())),
                    pa.array([[len(x) for x in p.texts] for p in pages], pa.list_(pa.int32())),
                ]
                key += n
                yield pa.RecordBatch.from_arrays(columns, ["key", "page_id", "url", "host", "body", "token", "parent", "flags", "texts", "lengths"])

    return rows.select("page_id", "url", "html").mapInArrow(run, READ)


def _pages_of(batch, columns: tuple[int, ...]):
    """Pages of an Arrow batch; columns: places of token, parent, flags and, if wanted, texts."""
    for i in range(batch.num_rows):
        token, parent = (batch.column(c)[i].values.to_numpy(zero_copy_only=False) for c in columns[:2])
        yield Page(token, parent, np.frombuffer(batch.column(columns[2])[i].as_py(), np.uint8), batch.column(columns[3])[i].as_py() if len(columns) > 3 else [])


TOKEN = "host string, token long, vector long, pages long, n long, chars long, place long, parent long, flags int"


def host_tokens(pages: DataFrame) -> DataFrame:
    """One row per host and token: its occurrence vector (an exclusive or of hashes of page and count), the pages that hold
    it, how often it stands on all, kept characters in it, the sum of its first places, and the token it lies in.

    Token 0 of each host counts its pages and their characters. pages: host, key, token, parent, flags, lengths.
    """

    def run(batches):
        held: dict[tuple, list] = {}

        def rows():
            columns = [pa.array([k[i] for k in held], t) for i, t in enumerate((pa.string(), pa.int64()))]
            columns.append(pa.array(np.array([x[0] for x in held.values()], np.uint64).view(np.int64)))
            columns += [pa.array([x[i] for x in held.values()], pa.int64()) for i in range(1, 6)] + [pa.array([x[6] for x in held.values()], pa.int32())]
            return pa.RecordBatch.from_arrays(columns, [c.split()[0] for c in TOKEN.split(", ")])

        for batch in batches:
            for host, key, page in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), _pages_of(batch, (2, 3, 4, 5))):
                length = page.lengths()
                tokens, first, back, count = np.unique(page.token, return_index=True, return_inverse=True, return_counts=True)
                chars = np.bincount(back, length, tokens.size).astype(np.int64) if tokens.size else length
                parents = np.where(page.parent[first] >= 0, page.token[page.parent[first]], 0) if tokens.size else tokens
                total = int(length[page.parent < 0].sum())
                seen = [(0, 1, total, 0, 0, 0), *zip(tokens.tolist(), count.tolist(), chars.tolist(), first.tolist(), parents.tolist(), page.flags[first].tolist())]
                for token, n, c, place, parent, flags in seen:
                    x = held.get((host, token))
                    if x is None:
                        x = held[host, token] = [0, 0, 0, 0, 0, parent, flags]
                    mixed = (key * 0x9E3779B97F4A7C15 + n * 0xC2B2AE3D27D4EB4F) & 0xFFFFFFFFFFFFFFFF
                    mixed = ((mixed ^ mixed >> 31) * 0xBF58476D1CE4E5B9) & 0xFFFFFFFFFFFFFFFF
                    x[0] ^= mixed ^ mixed >> 29
                    x[1] += 1
                    x[2] += n
                    x[3] += c
                    x[4] += place
                if len(held) > _HELD:
                    yield rows()
                    held.clear()
        yield rows()

    raw = pages.select("host", "key", "token", "parent", "flags", "lengths").mapInArrow(run, TOKEN)
    return raw.groupBy("host", "token").agg(F.bit_xor("vector").alias("vector"), *[F.sum(c).alias(c) for c in ("pages", "n", "chars", "place")], F.max("parent").alias("parent"), F.max("flags").alias("flags"))


def classes(tokens: DataFrame, support: float = 0.5, least: int = 3, size: int = 2) -> DataFrame:
    """host, pages, chars, classes: for hosts of at least `least` distinct pages, the groups of at least `size` tokens that
    have one occurrence vector, on at least `support` of the pages. A class's tokens are in the order of their mean places.

    They are bounded by the tokens of 1 / support pages.
    """
    # a host may hold a third of all tokens: its page count is laid out once per salt, and classes are spread over the salts
    salts = F.explode(F.sequence(F.lit(0), F.lit(_SALTS - 1)))
    sizes = tokens.where("token = 0").select(F.col("host").alias("h"), F.col("pages").alias("host_pages"), F.col("chars").alias("host_chars"), salts.alias("h_salt"))
    named = F.struct((F.col("place") / F.col("pages")).alias("place"), "token", "chars", "parent", "flags")
    grouped = tokens.where((F.col("token") != 0) & (F.col("pages") >= least)).groupBy("host", "vector", "pages", "n").agg(F.sort_array(F.collect_list(named)).alias("tokens")).where(F.size("tokens") >= size)
    grouped = grouped.withColumn("salt", F.pmod("vector", F.lit(_SALTS)).cast("int"))
    frequent = grouped.join(sizes, (F.col("host") == F.col("h")) & (F.col("salt") == F.col("h_salt"))).where((F.col("host_pages") >= least) & (F.col("pages") >= F.ceil(F.col("host_pages") * support)))
    return frequent.groupBy("host", "host_pages", "host_chars").agg(F.sort_array(F.collect_list(F.struct((-F.col("pages")).alias("rarity"), "vector", "pages", "n", "tokens"))).alias("classes"))


def longest_increasing(places: list[int]) -> list[int]:
    """Indices of a longest increasing run of places, not necessarily next to each other."""
    ends: list[int] = []
    last: list[int] = []
    before = [-1] * len(places)
    for i, x in enumerate(places):
        k = bisect_left(ends, x)
        before[i] = last[k - 1] if k else -1
        if k == len(ends):
            ends.append(x)
            last.append(i)
        else:
            ends[k], last[k] = x, i
    out = []
    at = last[-1] if last else -1
    while at >= 0:
        out.append(at)
        at = before[at]
    return out[::-1]


def examine(token: list[int], own: list[tuple[int, list[int]]]) -> tuple[set[int], set[tuple[int, int]]]:
    """On one page: tokens out of their class's order, and pairs of classes that cross. own: (class number, tokens in order)."""
    at: dict[int, list[int]] = defaultdict(list)
    for i, x in enumerate(token):
        at[x].append(i)
    wrong: set[int] = set()
    events = []
    for k, tokens in own:
        if not all(x in at for x in tokens):
            continue
        turns = min(len(at[x]) for x in tokens)
        flat = [(r, j, at[x][r]) for r in range(turns) for j, x in enumerate(tokens)]
        keep = set(longest_increasing([p for _, _, p in flat]))
        wrong.update(tokens[j] for i, (_, j, _) in enumerate(flat) if i not in keep)
        for r in range(turns):
            good = [p for i, (q, _, p) in enumerate(flat) if q == r and i in keep]
            if len(good) > 1:
                events += [(p, k, p == good[0], p == good[-1]) for p in good]
    crossing: set[tuple[int, int]] = set()
    stack: list[int] = []
    for _, k, opens, closes in sorted(events):
        if opens:
            stack.append(k)
            continue
        if k in stack:
            top = len(stack) - 1 - stack[::-1].index(k)
            crossing.update((min(k, z), max(k, z)) for z in stack[top + 1 :])
            if closes:
                del stack[top]
    return wrong, crossing


def checked(pages: DataFrame, found: DataFrame) -> DataFrame:
    """host, kind, a, b: kind 0 a token a of class number b that is out of order on some page, kind 1 classes a and b that cross."""

    def run(batches):
        seen: set[tuple] = set()
        for batch in batches:
            of_host: dict[str, list] = {}
            for i in range(batch.num_rows):
                host = batch.column(0)[i].as_py()
                if host not in of_host:
                    of_host[host] = [(k, x) for k, x in enumerate(batch.column(2)[i].as_py())]
                wrong, crossing = examine(batch.column(1)[i].values.to_pylist(), of_host[host])
                seen.update((host, 0, x, 0) for x in wrong)
                seen.update((host, 1, *x) for x in crossing)
        columns = list(zip(*seen)) or [()] * 4
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.int32(), pa.int64(), pa.int64()))], ["host", "kind", "a", "b"])

    ordered = found.select(F.col("host").alias("t_host"), F.transform("classes", lambda c: c["tokens"]["token"]).alias("orders"))
    return pages.join(ordered, F.col("host") == F.col("t_host")).select("host", "token", "orders").mapInArrow(run, "host string, kind int, a long, b long").distinct()


def nest(total: int, found: list[dict], wrong: set[int], crossing: set[tuple[int, int]]) -> Template | None:
    """The template of a host's classes, None if it has none. total: kept characters of its pages.

    Of classes that cross, the more frequent and then the larger one is valid.
    """
    valid: list[int] = []
    for k in sorted(range(len(found)), key=lambda k: (-found[k]["pages"], -len(found[k]["tokens"]), k)):
        if sum(x["token"] not in wrong for x in found[k]["tokens"]) > 1 and not any((min(k, v), max(k, v)) in crossing for v in valid):
            valid.append(k)
    tokens = {x["token"]: (x, found[k]) for k in valid for x in found[k]["tokens"] if x["token"] not in wrong}
    # a text is the template's if the element around it is: a sentence that all articles share stands in one that isn't
    fixed = {t for t, (x, _) in tokens.items() if x["flags"] & BLOCK_TOKEN and x["parent"] in tokens}
    changing = total - sum(x["chars"] for x, _ in tokens.values() if x["flags"] & BLOCK_TOKEN)
    if changing < SAME * total or changing <= 0:
        return None
    own: dict[int, int] = defaultdict(int)
    depth: dict[int, int] = {}
    for t in sorted(tokens, key=lambda t: tokens[t][0]["place"]):  # an element stands before what lies in it
        depth[t] = depth.get(tokens[t][0]["parent"], 0) + 1
    for t in sorted(tokens, key=lambda t: -tokens[t][0]["place"]):
        x = tokens[t][0]
        if x["flags"] & BLOCK_TOKEN:
            own[t] = x["chars"]
        own[x["parent"]] += own[t]
    holders = [(x, t) for t, (x, c) in tokens.items() if not x["flags"] & (BLOCK_TOKEN | LEAF) and c["n"] == c["pages"] and x["chars"] - own[t] >= 0.8 * changing and x["chars"] >= 0.5 * total]
    if not holders:
        return Template(None, frozenset(fixed))
    # elements that hold so much of the text lie in each other, in the order of their places
    marked = [h for h in holders if h[0]["flags"] & MAIN]
    pick = min(marked, key=lambda h: (h[0]["place"], h[1])) if marked else max(holders, key=lambda h: (h[0]["place"], h[1]))
    return Template(pick[1], frozenset(fixed))


def templates(pages: DataFrame) -> DataFrame:
    """host, holder, fixed: one row per host that has a template. pages: as read_pages gives them, copies taken out."""
    found = stored(classes(host_tokens(pages)), "html-classes")
    faults = checked(pages, found).groupBy(F.col("host").alias("f_host")).agg(F.collect_list(F.struct("kind", "a", "b")).alias("faults"))

    def run(batches):
        for batch in batches:
            hosts, holders, fixed = [], [], []
            for host, total, own, faults in zip(*(batch.column(i).to_pylist() for i in range(4))):
                faults = faults or []
                t = nest(total, own, {f["a"] for f in faults if f["kind"] == 0}, {(f["a"], f["b"]) for f in faults if f["kind"] == 1})
                if t is not None:
                    hosts.append(host)
                    holders.append(t.holder)
                    fixed.append(sorted(t.fixed))
            yield pa.RecordBatch.from_arrays([pa.array(hosts, pa.string()), pa.array(holders, pa.int64()), pa.array(fixed, pa.list_(pa.int64()))], ["host", "holder", "fixed"])

    return found.join(faults, F.col("host") == F.col("f_host"), "left").select("host", "host_chars", "classes", "faults").mapInArrow(run, "host string, holder long, fixed array<long>")


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text, n_chars, by for every row; by says what decided: 'template' or 'page' (its own marks or body).

    Null or empty html gives an empty text, as does a page without a kept block. Pages of hosts without a template, and
    null or odd addresses (one host, named by the empty string), are read by the page's own marks. Repeated rows come
    out as often as they are in the table; a template is learned from pages of different text only. Whole pages are read,
    elements of any depth, blocks of any length; other columns are ignored; an empty table gives no row.
    """
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"))
    read = stored(read_pages(rows), "html-tokens")
    # copies of a page say nothing about the template: one page of each host and text is counted
    first = stored(read.groupBy("host", "body").agg(F.min("key").alias("k")).select("k"), "html-first")
    distinct = read.join(first, F.col("key") == F.col("k"), "left_semi").select("host", "key", "token", "parent", "flags", "lengths")
    found = stored(templates(distinct), "html-templates").withColumnRenamed("host", "t_host")
    discard(first)

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                known = [Template(h, frozenset(f or ())) for h, f in zip(part.column(6).to_pylist(), part.column(7).to_pylist())]
                read_, texts, by = list(_pages_of(part, (2, 3, 4, 5))), [], []
                for page, template in zip(read_, known):
                    texts.append(article(page, template))
                    by.append("template" if template.holder is not None and template.holder in page.token else "page")
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64()), pa.array(by, pa.string())], ["page_id", "url", "text", "n_chars", "by"])

    joined = read.join(found, F.col("host") == F.col("t_host"), "left").select("page_id", "url", "token", "parent", "flags", "texts", "holder", "fixed")
    return joined.mapInArrow(run, "page_id long, url string, text string, n_chars long, by string")
