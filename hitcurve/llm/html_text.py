"""Main text of web pages through wrappers inferred for each host.

A page is a stream of tags and texts, nested by its tags. Menus, headers, footers,
sidebars, notices, adverts, forms and reader comments are left out of it, told by tag,
role, class, id and hidden attributes of the element itself, whole class words only;
what is told by name alone stays if it holds the article, the main element or, for
words that also name layouts, most of the page's text; comments never stay. The streams of a host are
aligned one after another into a wrapper, a regular expression without unions:
equal neighbours and short cycles fold into repeated groups, what only one side has
becomes optional, and differing texts become text slots. Slots gather how often
they occur, how long and how much linked their texts are, and whether they change.

Each slot is then labelled: inside an article, inside the main element, inside the
region that holds most of the changing unlinked text, or none of these. A page is
matched against its host's wrapper and gives the texts of its articles, with those of
the main element around them where these are longer, else of the region.

Wrappers merge in any order of pages, so partitions align their own pages first and
hot hosts are merged in salted steps. A level of a wrapper with more than MOST_ITEMS
items joins those of one key, then those of one tag, so wrappers stay bounded; pages
may nest to any depth. Null html gives an empty text, a null url belongs to the host
without a name. Repeated rows give repeated results, empty tables none, extra columns
are ignored, very long pages are read whole.
"""

from __future__ import annotations

import html
import json
import re
import sys
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hitcurve.llm.common import row_pass
from hitcurve.storage import materialise

MOST_ITEMS = 200
DEEPEST = 1 << 20  # Python calls, which take no native stack; pages nest as deep as they like
BROADCAST_BYTES = 32 << 20

# fixed values
BLOCKS = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup html legend li main menu nav ol p pre search section summary table tbody td tfoot th thead tr ul button select noscript iframe".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title".split())
UNSEEN = frozenset("nav footer aside form button select noscript iframe menu dialog search fieldset template svg math canvas audio video object".split())
UNSEEN_ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog alert menu menubar toolbar form".split())
UNSEEN_WORDS = frozenset("ad ads advert adverts advertisement advertising sponsor sponsored sponsors menu navbar nav navigation breadcrumb breadcrumbs footer masthead topbar cookie cookies consent newsletter subscribe pagination pager".split())
COMMENT_WORDS = frozenset("comment comments replies discussion disqus respond".split())
LAYOUT_WORDS = frozenset("banner promo promos sidebar side notice notices alert share sharing social related recommended popup modal overlay login signup search toolbar dialog hidden".split())
SITE_WORDS = frozenset("site page main top global".split())
NEGATIONS = frozenset("has no not with without overflow backface".split())
GLUED = re.compile(r"comment(?:s?(?:list|area|section|form|box|thread|wrap|wrapper))|cookie(?:banner|bar|notice|consent)|side(?:bar|nav)|foot(?:er|bar)|nav(?:bar|menu)|social(?:bar|links)|ad(?:box|slot|banner|unit)")
CLOSES_P = BLOCKS - frozenset("body html caption dd dt figcaption legend li summary tbody td tfoot th thead tr button select noscript iframe".split())
LEAVES = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd pre tr td th caption figcaption blockquote summary".split())
CLOSED_BY_OWN = {"li": ("li", "ul ol menu"), "dt": ("dt dd", "dl"), "dd": ("dt dd", "dl"), "tr": ("tr td th", "table"), "td": ("td th", "tr table"), "th": ("td th", "tr table")}

TAG = re.compile(r"<(?:!--.*?(?:-->|\Z)|[!?][^>]*(?:>|\Z)|(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*)(?:>|\Z))", re.S)
ATTRIBUTE = re.compile(r"""([^\s"'=<>/]+)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""")
WORD = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|[0-9]+")


def attributes_of(source: str) -> dict[str, str]:
    """Attributes by lower-case name; the first of a name counts."""
    found: dict[str, str] = {}
    for name, value in ATTRIBUTE.findall(source):
        found.setdefault(name.lower(), html.unescape(value[1:-1] if value[:1] in ("'", '"') else value))
    return found


def hidden(attributes: dict[str, str]) -> bool:
    """Whether attributes hide their element: hidden itself (found by search or not), aria-hidden, or a style without display."""
    return (
        "hidden" in attributes and not attributes["hidden"].lower().startswith("until")
        or attributes.get("aria-hidden", "").strip().lower() == "true"
        or bool(re.search(r"(?i)display\s*:\s*none|visibility\s*:\s*hidden", attributes.get("style", "")))
    )


def named(token: str) -> int:
    """3 if a class or id names reader comments, 2 another part that is no article, 1 one that may also name a layout, else 0."""
    words = [w.lower() for w in WORD.findall(token)]
    if not words or words[0] in NEGATIONS:
        return 0
    ends = {words[0], words[-1], "".join(words)}
    if ends & COMMENT_WORDS or any(w.startswith("comment") and GLUED.fullmatch(w) for w in ends):
        return 3
    if ends & UNSEEN_WORDS or any(GLUED.fullmatch(w) for w in ends) or words[-1] == "header" and (len(words) == 1 or words[0] in SITE_WORDS):
        return 2
    return 1 if ends & LAYOUT_WORDS else 0


class Page:
    """Nested token stream of a page's shown parts: nodes are [key, kids], texts are ["#", text, linked characters]."""

    def __init__(self, source: str) -> None:
        # of an open element: its name, its node (None if left out), how its names tell of it, and whether it is a block
        root: list = ["", []]
        self.open: list[tuple[str, list | None, int, bool]] = [("", root, 0, True)]
        self.doubtful: list[tuple[list, list]] = []  # (kids of the parent, node) of what is left out by name
        self.text: list[str] = []
        self.linked = self.links = 0
        at, end = 0, len(source)
        while at < end:
            m = TAG.search(source, at)
            if m is None:
                self._add_text(source[at:])
                break
            if m.start() > at:
                self._add_text(source[at : m.start()])
            at = m.end()
            if m[2]:
                name = m[2].lower()
                if m[1]:
                    self._end(name)
                elif name in RAW:
                    close = re.compile(rf"</{name}\b[^>]*(?:>|\Z)", re.I).search(source, at)
                    at = close.end() if close else end
                else:
                    self._start(name, m[3])
        self._flush()
        self.kids = self._settled(root)

    def _add_text(self, text: str) -> None:
        if self.open[-1][1] is not None:
            self.text.append(text)
            if self.links:
                self.linked += len(text)

    def _flush(self) -> None:
        if self.text:
            text = " ".join(html.unescape("".join(self.text)).split())
            home = next(x[1] for x in reversed(self.open) if x[3])
            if text and home is not None:
                home[1].append(["#", text, min(self.linked, len(text))])
            self.text, self.linked = [], 0

    def _close(self, names, until=()) -> None:
        for i in range(len(self.open) - 1, 0, -1):
            if self.open[i][0] in until:
                return
            if self.open[i][0] in names:
                if any(x[3] for x in self.open[i:]):
                    self._flush()
                del self.open[i:]
                return

    def _start(self, name: str, source: str) -> None:
        if name == "br":
            self._add_text(" ")
        elif name == "a":
            self.links += 1
        if name in VOID:
            if name == "hr":
                self._flush()
            return
        attributes = attributes_of(source) if source else {}
        names = sorted({*attributes.get("class", "").split(), *attributes.get("id", "").split()})
        told = max(map(named, names), default=0)
        gone = name in UNSEEN or hidden(attributes) or attributes.get("role", "").strip().lower() in UNSEEN_ROLES or name == "header" and not any(x[0] in ("article", "main") for x in self.open)
        if name in ("article", "main") and told < 2 or name in ("html", "body"):
            told, gone = 0, gone and name not in ("html", "body")
        if name not in BLOCKS:
            # what is left out inside a block does not end it
            if (gone or told and name != "a") and not source.endswith("/"):
                self.open.append((name, None, 0, False))
            return
        self._flush()
        if name in CLOSES_P:
            self._close(("p",), ("td", "th", "li", "div", "article", "section"))
        if name in CLOSED_BY_OWN:
            own, until = CLOSED_BY_OWN[name]
            self._close(own.split(), until.split())
        above = self.open[-1][1]
        if gone or above is None:
            self.open.append((name, None, 0, True))
            return
        node = [name + "".join(f".{re.sub(r'[0-9]+', '0', x)}" for x in names), []]
        above[1].append(node)
        if told:
            self.doubtful.append((above[1], node, told))
        self.open.append((name, node, told, True))

    def _end(self, name: str) -> None:
        if name == "a":
            self.links = max(0, self.links - 1)
        self._close((name,))

    def _settled(self, root: list) -> list:
        """Drop what names tell to be no article, unless it holds an article, the main element or, told by layout words, most of the text."""
        if not self.doubtful:
            return root[1]
        whole, dropped, lists = regions(root), set(), {}
        for kids, node, told in self.doubtful:
            if id(node) in dropped:
                continue
            found, characters, inside = regions(node)
            if told < 3 and found and found == whole[0] or told == 1 and not whole[0] and 10 * characters > 6 * whole[1]:
                continue
            dropped.update(inside, [id(node)])
            lists[id(kids)] = kids
        for kids in lists.values():
            kids[:] = [x for x in kids if id(x) not in dropped]
        return root[1]


def regions(node: list) -> tuple[int, int, list[int]]:
    """Articles and main elements inside a node that are no comments, its characters of text outside links, and its inner nodes."""
    found, characters, inside = 0, 0, []
    rest = [node]
    while rest:
        for x in rest.pop()[1]:
            if x[0] == "#":
                characters += len(x[1]) - x[2]
            else:
                found += tag_of(x[0]) in ("article", "main") and not any(named(w) >= 2 for w in x[0].split(".")[1:])
                inside.append(id(x))
                rest.append(x)
    return found, characters, inside


def tag_of(key: str) -> str:
    return key.partition(".")[0]


def shape(kids: list) -> list[tuple[str, list]]:
    """(key, instances) of neighbouring kids, with runs of a key and cycles of up to three keys folded."""
    out: list[tuple[str, list]] = []
    i, n = 0, len(kids)
    while i < n:
        for period in (1, 2, 3):
            keys = [k[0] for k in kids[i : i + period]]
            j = i + period
            while len(keys) == period and j + period <= n and [k[0] for k in kids[j : j + period]] == keys:
                j += period
            if j > i + period:
                break
        else:
            period, j, keys = 1, i + 1, [kids[i][0]]
        if period == 1:
            out.append((keys[0], kids[i:j]))
        else:
            out.append((f"({' '.join(keys)})", [["", kids[a : a + period]] for a in range(i, j, period)]))
        i = j
    return out


def wrapper_of(kids: list) -> list:
    """Wrapper of one sequence: items [key, optional, repeated, inner], inner of texts [n, chars, linked, checksum]."""
    items = []
    for key, instances in shape(kids):
        if key == "#":
            inner = [len(instances), sum(len(x[1]) for x in instances), sum(x[2] for x in instances), zlib.crc32(instances[0][1].encode("utf-8", "replace")) if len(instances) == 1 else 0]
        else:
            inner = wrapper_of(instances[0][1])
            for x in instances[1:]:
                inner = aligned(inner, wrapper_of(x[1]))
        items.append([key, False, len(instances) > 1, inner])
    return bounded(items)


def _joined(a: list, b: list) -> list:
    if a[0] == "#":
        inner = [a[3][0] + b[3][0], a[3][1] + b[3][1], a[3][2] + b[3][2], a[3][3] if a[3][3] == b[3][3] else 0]
    else:
        inner = aligned(a[3], b[3])
    return [a[0], a[1] or b[1], a[2] or b[2], inner]


def _optional(item: list) -> list:
    return [item[0], True, *item[2:]]


def bounded(items: list) -> list:
    """At most MOST_ITEMS items, or one of each tag: items of a key join where they first stand, then those of a tag."""
    for short in (lambda key: key, lambda key: key if key[0] == "(" else tag_of(key), lambda key: "()" if key[0] == "(" else tag_of(key)):
        if len(items) <= MOST_ITEMS:
            return items
        held: dict[str, list] = {}
        for item in items:
            key = short(item[0])
            named_so = [key, True, True, item[3]]
            held[key] = _joined(held[key], named_so) if key in held else named_so
        items = list(held.values())
    return items


def aligned(a: list, b: list) -> list:
    """Align two sequences of items: common ones join, others become optional."""
    head = 0
    while head < min(len(a), len(b)) and a[head][0] == b[head][0]:
        head += 1
    tail = 0
    while tail < min(len(a), len(b)) - head and a[-1 - tail][0] == b[-1 - tail][0]:
        tail += 1
    x, y = a[head : len(a) - tail], b[head : len(b) - tail]
    middle: list = []
    if x and y:
        best = [[0] * (len(y) + 1) for _ in range(len(x) + 1)]
        for i in range(len(x) - 1, -1, -1):
            for j in range(len(y) - 1, -1, -1):
                best[i][j] = best[i + 1][j + 1] + 1 if x[i][0] == y[j][0] else max(best[i + 1][j], best[i][j + 1])
        i = j = 0
        while i < len(x) and j < len(y):
            if x[i][0] == y[j][0]:
                middle.append(_joined(x[i], y[j]))
                i, j = i + 1, j + 1
            elif best[i + 1][j] >= best[i][j + 1]:
                middle.append(_optional(x[i]))
                i += 1
            else:
                middle.append(_optional(y[j]))
                j += 1
        middle += [_optional(z) for z in [*x[i:], *y[j:]]]
    else:
        middle = [_optional(z) for z in [*x, *y]]
    joined = [_joined(p, q) for p, q in zip(a[:head], b[:head], strict=True)]
    last = [_joined(p, q) for p, q in zip(a[len(a) - tail :], b[len(b) - tail :], strict=True)] if tail else []
    return bounded(joined + middle + last)


def packed(wrapper: list) -> str:
    """A wrapper as JSON without nesting: its items in page order, each with its depth."""
    flat, rest = [], [(0, item) for item in reversed(wrapper)]
    while rest:
        depth, (key, optional, repeated, inner) = rest.pop()
        text = key == "#"
        flat.append([depth, key, optional, repeated, inner if text else None])
        if not text:
            rest += [(depth + 1, item) for item in reversed(inner)]
    return json.dumps(flat)


def unpacked(text: str) -> list:
    levels: list[list] = [[]]
    for depth, key, optional, repeated, inner in json.loads(text):
        item = [key, optional, repeated, inner if key == "#" else []]
        del levels[depth + 1 :]
        levels[depth].append(item)
        levels.append(item[3])
    return levels[0]


def _constant(inner: list, pages: int) -> bool:
    """Whether a text slot holds one text all the time, on half of the pages and three at least."""
    return bool(inner[3]) and inner[0] >= max(3, pages / 2)


def _mass(items: list, pages: int) -> int:
    """Characters of changing, unlinked text."""
    total = 0
    for key, _, _, inner in items:
        if key == "#":
            total += 0 if _constant(inner, pages) else inner[1] - inner[2]
        else:
            total += _mass(inner, pages)
    return total


def _region(items: list, least: float, pages: int) -> list:
    """The deepest container with at least that much text."""
    for key, _, _, inner in items:
        if key != "#" and tag_of(key) not in LEAVES and _mass(inner, pages) >= least:
            return _region(inner, least, pages)
    return items


def labelled(items: list, pages: int = 1) -> list:
    """The wrapper with a label for each slot: 3 in an article, 2 in the main element, 1 in the region of most text, 0 none."""
    chosen = _region(items, max(1.0, 0.6 * _mass(items, pages)), pages)

    def walk(seq: list, level: int, inside: bool) -> list:
        inside = inside or seq is chosen
        out = []
        for key, optional, repeated, inner in seq:
            if key == "#":
                plain = inside and not _constant(inner, pages) and 2 * inner[2] < max(1, inner[1])
                out.append([key, optional, repeated, level or int(plain)])
            else:
                out.append([key, optional, repeated, walk(inner, max(level, {"article": 3, "main": 2}.get(tag_of(key), 0)), inside)])
        return out

    return walk(items, 0, False)


def matched(kids: list, wrapper: list, found: list) -> None:
    """Append (label, text) of each text, in page order, by matching the stream against a labelled wrapper."""
    at = 0
    for key, instances in shape(kids):
        for name in (key, "()" if key[0] == "(" else tag_of(key)):
            place = next((i for i in range(at, len(wrapper)) if wrapper[i][0] == name), None)
            if place is not None:
                at = place
                break
            place = next((i for i in range(at) if wrapper[i][0] == name), None)
            if place is not None:
                break
        else:
            continue
        for x in instances:
            if key == "#":
                found.append((wrapper[place][3], x[1]))
            else:
                matched(x[1], wrapper[place][3], found)


def extract(source: str | None, wrapper: list) -> str:
    found: list = []
    matched(Page(source or "").kids, wrapper, found)
    best = max((label for label, _ in found), default=0)
    if best == 3 and sum(len(t) for label, t in found if label == 2) > sum(len(t) for label, t in found if label == 3):
        best = 2
    return "\n".join(text for label, text in found if label >= best) if best > 0 else ""


def with_host(pages: DataFrame) -> DataFrame:
    """page_id, url, html and the host that the url names."""
    return pages.select("page_id", "url", "html", F.regexp_extract(F.lower(F.coalesce("url", F.lit(""))), "^[a-z][a-z0-9+.-]*://([^/?#]*)", 1).alias("host"))


def infer_wrappers(pages: DataFrame, salts: int = 64) -> DataFrame:
    """(host, wrapper, pages): the aligned token streams of all pages of each host, as JSON."""
    keyed = with_host(pages).select("host", "html")

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sys.setrecursionlimit(DEEPEST)
        held: dict[str, list] = {}
        pages: dict[str, int] = {}

        def flush() -> pa.RecordBatch:
            made = pa.RecordBatch.from_pydict({"host": pa.array(list(held), pa.string()), "wrapper": pa.array(list(map(packed, held.values())), pa.string()), "pages": pa.array([pages[h] for h in held], pa.int64())})
            pages.clear()
            held.clear()
            return made

        for batch in batches:
            for host, source in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                own = wrapper_of(Page(source.as_py() or "").kids)
                held[host] = aligned(held[host], own) if host in held else own
                pages[host] = pages.get(host, 0) + 1
            if len(held) > 2000:
                yield flush()
        if held:
            yield flush()

    def merge(frame):
        sys.setrecursionlimit(DEEPEST)
        rest = iter(frame["wrapper"])
        whole = unpacked(next(rest))
        for x in rest:
            whole = aligned(whole, unpacked(x))
        return frame.iloc[:1].assign(wrapper=packed(whole), pages=int(frame["pages"].sum()))

    own = keyed.mapInArrow(partial, "host string, wrapper string, pages long").withColumn("salt", F.spark_partition_id() % salts)
    once = own.groupBy("host", "salt").applyInPandas(merge, "host string, wrapper string, pages long, salt int")
    return once.groupBy("host").applyInPandas(lambda f: merge(f)[["host", "wrapper", "pages"]], "host string, wrapper string, pages long")


def label_wrappers(wrappers: DataFrame) -> DataFrame:
    def rows(given: dict) -> dict:
        sys.setrecursionlimit(DEEPEST)
        return {"host": given["host"], "wrapper": [packed(labelled(unpacked(x), n)) for x, n in zip(given["wrapper"], given["pages"], strict=True)]}

    return row_pass(wrappers, ["host", "wrapper", "pages"], "host string, wrapper string", rows)


def main_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars of every page."""
    labels = materialise(label_wrappers(infer_wrappers(pages)), "wrappers")
    size = labels.agg(F.sum(F.length("wrapper") + F.length("host"))).first()[0] or 0
    joined = with_host(pages).join(F.broadcast(labels) if size <= BROADCAST_BYTES else labels, "host", "left")
    known: dict[str, list] = {}

    def rows(given: dict) -> dict:
        sys.setrecursionlimit(DEEPEST)
        texts = []
        for source, wrapper in zip(given["html"], given["wrapper"], strict=True):
            if wrapper not in known:
                if len(known) > 500:
                    known.clear()
                known[wrapper] = unpacked(wrapper or "[]")
            texts.append(extract(source, known[wrapper]))
        return {"page_id": given["page_id"], "url": given["url"], "text": texts, "n_chars": list(map(len, texts))}

    return row_pass(joined, ["page_id", "url", "html", "wrapper"], "page_id long, url string, text string, n_chars long", rows)


def query(spark, sf_dir: str) -> DataFrame:
    return main_text(spark.read.parquet(f"{sf_dir}/pages.parquet"))
