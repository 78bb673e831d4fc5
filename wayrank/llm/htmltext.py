"""Main text of web pages by template deduction over equivalence classes.

Tokens are elements told apart by their path of open elements, and text blocks told
apart by path and content. Over the pages of a host each token has a vector: how often
each page holds it. Tokens with equal vectors make an equivalence class; a class that a
share of the host's pages supports is valid on those pages on which its members stand in
one order. The element tree nests the classes: a class lies in the slot of the element
around it. Text in valid classes is the host's template, what is left is data, and the
article's slot is the innermost element, once per page, that holds most of the data.

Text is taken from a page's article element or else from its slot, and nothing in it
counts as template. Flat pages, whose slot is the body, lose their template's blocks.
What HTML says is not an article (menus, forms, scripts and so on) and what is named so
is left out; on hosts without a template nothing but these names decides.

A vector is never stored: a token's class is a sum of hashes of (page, count), which
partial aggregation adds up, so a host with a third of all pages costs no more than
others. What is collected for a host are tokens that a share of its pages hold, which
grows with a page's size and not with their number. Parsing takes linear time.
"""

from __future__ import annotations

import html
import json
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wayrank.llm.common import cut
from wayrank.llm.url_filter import split_url

#: Template tokens that may be broadcast (a dozen bytes each), and salts of a host beyond that.
MOST_SENT, SALTS = 500_000, 64
#: Pages that must support a class: a share of the host's, and at least so many.
SHARE, LEAST = 0.3, 4

# Quantifiers are possessive and ATTRIBUTE begins at a name's first letter: nothing is read twice.
_OTHER = r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*+>?"
TOKEN = re.compile(_OTHER + r"|<(/?)([a-zA-Z][a-zA-Z0-9:-]*+)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>", re.S)
#: For pages with a quote that is never closed: there a tag ends at the next ``>``.
PLAIN = re.compile(_OTHER + r"|<(/?)([a-zA-Z][a-zA-Z0-9:-]*+)([^>]*+)>", re.S)
TAG = re.compile(r"</?[a-zA-Z]")
ATTRIBUTE = re.compile(r"(?<![a-zA-Z-])([a-zA-Z-]++)\s*+=\s*+(\"[^\"]*+\"|'[^']*+'|[^\s\"'>]++)")
NAMED = re.compile(r"([^\s\"'<>/=]++)(?:\s*+=\s*+(\"[^\"]*+\"|'[^']*+'|[^\s\"'>]++))?+")

# HTML element names by kind.
RAW = {"script", "style", "textarea", "title", "noscript", "iframe", "xmp", "noembed", "noframes", "template"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
INLINE = {"a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "ins", "kbd", "label", "mark", "q", "rp", "rt", "ruby", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr", "img"}
DROPPED = {"nav", "footer", "aside", "form", "script", "style", "noscript", "iframe", "template", "head", "title", "button", "select", "option", "textarea", "input", "menu", "dialog", "svg", "canvas", "object", "embed", "audio", "video", "map", "datalist", "fieldset", "xmp", "noembed", "noframes"}
MAIN = {"article", "main"}
#: Elements that can be an article's slot.
HOLDERS = {"html", "body", "div", "section", "article", "main", "center", "table", "tbody", "tr", "td"}
# Words in class, id or role that name what is not the article.
MARKS = {
    "ad", "ads", "adv", "advert", "adverts", "advertisement", "advertising", "sponsor", "sponsored", "promo", "promotion", "banner", "cookie", "cookies", "consent", "gdpr", "notice", "notices", "alert",
    "popup", "modal", "overlay", "newsletter", "subscribe", "subscription", "signup", "login", "sidebar", "aside", "widget", "menu", "nav", "navbar", "navigation", "breadcrumb", "breadcrumbs", "toc", "footer", "header",
    "masthead", "comment", "comments", "disqus", "reply", "replies", "respond", "discussion", "share", "sharing", "social", "related", "recommended", "recommendations", "pagination", "pager", "tags", "toolbar",
    "skip", "search", "form", "complementary", "contentinfo", "paywall", "outbrain", "taboola", "hidden",
}
#: Words beside a mark that say where or what shape it is.
SHAPES = {"left", "right", "top", "bottom", "bar", "box", "list", "slot", "unit", "item", "items", "link", "links", "button", "buttons", "site", "global"}
#: Elements that end an open paragraph.
BLOCK_ENDS_P = {"address", "article", "aside", "blockquote", "div", "dl", "fieldset", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6", "header", "hr", "main", "nav", "ol", "p", "pre", "section", "table", "ul", "figure", "details"}
#: Elements that end an open one of the same kind.
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}


def _names(attributes: str) -> list[str]:
    """Values of class, id and role."""
    if not attributes:
        return []
    return [value.strip("\"'") for name, value in ATTRIBUTE.findall(attributes) if name.lower() in ("class", "id", "role")]


def _words(value: str) -> list[str]:
    return [n for n in re.split(r"[^a-z0-9]+", re.sub(r"([a-z])([A-Z])", r"\1 \2", value).lower()) if n]


def _hidden(attributes: str) -> bool:
    """Whether the attributes hide the element; what other attributes say doesn't matter."""
    if not attributes or ("hidden" not in (low := attributes.lower()) and "display" not in low):
        return False
    for name, value in NAMED.findall(attributes):
        name, value = name.lower(), value.strip("\"'").strip().lower()
        if (name == "hidden" and value != "until-found") or (name == "aria-hidden" and value == "true") or (name == "style" and re.search(r"display\s*+:\s*+none", value)):
            return True
    return False


def _marked(names: list[str], inside: bool) -> bool:
    """Whether a whole name in class, id or role says that this is not the article: all its words are marks, apart from shapes."""
    for value in names:
        for one in value.split():
            words = {w for w in _words(one) if w not in SHAPES and not w.isdigit()}
            # An article has a header of its own.
            if words and words <= MARKS and not (inside and words == {"header"}):
                return True
    return False


@dataclass
class Parsed:
    """Elements (number 0 is the page) with their parents before them, and text blocks, both in page order."""

    name: list[str] = field(default_factory=lambda: [""])
    parent: list[int] = field(default_factory=lambda: [0])
    token: list[int] = field(default_factory=lambda: [0])  # hash of the path with this element
    dropped: list[bool] = field(default_factory=lambda: [False])
    main: list[bool] = field(default_factory=lambda: [False])
    marked: list[bool] = field(default_factory=lambda: [False])
    text: list[str] = field(default_factory=list)
    at: list[int] = field(default_factory=list)  # a block's element
    block: list[int] = field(default_factory=list)  # a block's token


class _Stack:
    """Open elements, and for each question that tags ask the places of those that answer it."""

    def __init__(self) -> None:
        self.open, self.by_name = [0], {}
        self.blocks, self.outer = [0], [0]  # places of those not inline; of those neither inline nor a paragraph

    def push(self, element: int, name: str) -> None:
        place = len(self.open)
        self.open.append(element)
        self.by_name.setdefault(name, []).append(place)
        if name not in INLINE:
            self.blocks.append(place)
            if name != "p":
                self.outer.append(place)

    def cut(self, place: int, names: list[str]) -> None:
        while len(self.open) > place:
            name = names[self.open.pop()]
            self.by_name[name].pop()
            for places in (self.blocks, self.outer):
                if places[-1] == len(self.open):
                    places.pop()


def parse(page: str | None) -> Parsed:
    """Elements and text blocks of a page; unclosed and stray tags are put right."""
    page, out = page or "", Parsed()
    stack, pending, at, token_of = _Stack(), [], 0, TOKEN
    mark, mark_parent = [0], [0]  # an element's innermost marked element, by number; and that one's
    around_main, around_article = {0}, {0}  # marked elements that enclose them

    def flush() -> None:
        text = " ".join(html.unescape("".join(pending)).split())
        pending.clear()
        if text:
            top = stack.open[-1]
            out.text.append(text)
            out.at.append(top)
            out.block.append(xxhash.xxh64_intdigest(f"{out.token[top]}|{text}") >> 1)

    def close(place: int) -> None:
        if stack.blocks[-1] >= place:
            flush()
        stack.cut(place, out.name)

    while at < len(page):
        start = page.find("<", at)
        if start < 0:
            pending.append(page[at:])
            break
        pending.append(page[at:start])
        found = token_of.match(page, start)
        if not found and TAG.match(page, start):
            token_of = PLAIN  # from here on no quote saves a tag's end
            found = PLAIN.match(page, start)
            if not found:
                break  # the page ends within a tag
        if not found:
            pending.append("<")
            at = start + 1
            continue
        at = found.end()
        name = (found[2] or "").lower()
        if not name:
            if page.startswith("<![CDATA[", start):
                pending.append(html.escape(found[0][9:].removesuffix("]]>"), quote=False))
            continue
        if found[1]:
            places = stack.by_name.get(name)
            # An inline end tag doesn't close blocks that were opened since.
            if places and not (name in INLINE and stack.blocks[-1] > places[-1]):
                close(places[-1])
            elif name not in INLINE:
                flush()
            continue
        if name not in INLINE:
            flush()
        if name in BLOCK_ENDS_P and out.name[stack.open[stack.blocks[-1]]] == "p":
            close(stack.blocks[-1])
        for kind in SIBLINGS.get(name, ()):
            place = stack.outer[-1]
            if place and out.name[stack.open[place]] == kind:
                close(place)
        if name in VOID:
            continue
        names, top = _names(found[3]), stack.open[-1]
        words = [w for n in names for w in _words(n)]
        inside = out.main[top] or name in MAIN or "main" in words
        # Articles in an article are comments and the like.
        spared = name in ("html", "body", "main") or (name == "article" and not stack.by_name.get("article"))
        here = len(out.name)
        out.name.append(name)
        out.parent.append(top)
        out.token.append(xxhash.xxh64_intdigest(f"{out.token[top]}/{name}.{'.'.join(words)}") >> 1)
        out.dropped.append(out.dropped[top] or name in DROPPED or _hidden(found[3]) or (name == "header" and not inside))
        out.main.append(inside)
        if names and not spared and _marked(names, out.main[top]):
            mark_parent.append(mark[top])
            mark.append(len(mark_parent) - 1)
        else:
            mark.append(mark[top])
        if spared and name in MAIN:
            around, m = around_main if name == "main" else around_article, mark[here]
            while m not in around:
                around.add(m)
                m = mark_parent[m]
        if name in RAW:
            end = re.compile(rf"</{name}\s*+>", re.I).search(page, at)
            at = end.end() if end else len(page)
        else:
            stack.push(here, name)
    flush()
    # What encloses main is no side matter; what encloses an article is not, if nothing else holds one.
    if not any(out.main[e] and not out.dropped[e] and mark[e] in around_main for e in out.at):
        around_main |= around_article
    out.marked = [m not in around_main for m in mark]
    return out


def occurrences(page: str | None) -> list[tuple[int, int, int, int, int, int]]:
    """Per token (token, that of the element around it, kind, count, place, words of data in it).

    Kinds: 0 the page, 1 an element that can be a slot, 2 such a one that says it is the
    article, 3 any other element that makes blocks, 4 a block of text. Text that is
    dropped or marked is no data. A page without elements has no tokens: it says nothing
    about a template.
    """
    p = parse(page)
    if len(p.name) < 2:
        return []
    words = [0] * len(p.name)
    got: dict[tuple[int, int], list[int]] = {}
    order = 0
    blocks = iter(range(len(p.text)))
    for e in range(1, len(p.name)):
        if p.name[e] in INLINE or p.dropped[e]:
            continue
        kind = 3 if p.name[e] not in HOLDERS else 2 if p.name[e] in MAIN and not p.main[p.parent[e]] else 1
        got.setdefault((p.token[e], kind), [p.token[_around(p, p.parent[e])], 0, e, 0])[1] += 1
    for order in blocks:
        e = p.at[order]
        if p.dropped[e]:
            continue
        n = 0 if p.marked[e] else len(p.text[order].split())
        words[e] += n
        row = got.setdefault((p.block[order], 4), [p.token[_around(p, e)], 0, order, 0])
        row[1] += 1
        row[3] += n
    for e in range(len(p.name) - 1, 0, -1):
        words[p.parent[e]] += words[e]
        if words[e] and not p.dropped[e] and p.name[e] not in INLINE:
            for kind in (1, 2, 3):
                if (p.token[e], kind) in got:
                    got[p.token[e], kind][3] += words[e]
    return [(0, 0, 0, 1, 0, words[0]), *((token, up, kind, n, place, data) for (token, kind), (up, n, place, data) in got.items())]


def _around(p: Parsed, e: int) -> int:
    """The innermost element that makes blocks, from this one outwards."""
    while e and p.name[e] in INLINE:
        e = p.parent[e]
    return e


@dataclass(frozen=True)
class Template:
    """Slots by token: their depth; and blocks by token: their class and their place in its order."""

    slots: dict[int, int] = field(default_factory=dict)
    blocks: dict[int, tuple[int, int]] = field(default_factory=dict)

    def valid(self, p: Parsed) -> set[int]:
        """Tokens of those classes whose members stand in their order on a page."""
        seen: dict[int, list[tuple[int, int]]] = {}
        for token in p.block:
            if token in self.blocks:
                cls, place = self.blocks[token]
                seen.setdefault(cls, []).append((place, token))
        out = set()
        for members in seen.values():
            every = sorted({place for place, _ in members})
            if [place for place, _ in members] == every * (len(members) // len(every)):
                out |= {token for _, token in members}
        return out


def deduce(tokens: list[tuple[int, int, int, str, int, int, float, int]], share: float = 0.5) -> Template:
    """A host's template from its supported tokens (token, up, kind, vector, pages, count, mean place, words).

    Tokens with one vector are a class, its blocks in the order of their mean places.
    Slots are the elements, once on each page that holds them, with at least ``share`` of
    the data that those pages have on average; below an article element there is none.
    """
    by_token = {(t[0], t[2]): t for t in tokens}
    elements = {t[0]: t for t in tokens if t[2] in (1, 2, 3)}
    classes: dict[str, list[tuple[float, int]]] = {}
    data = {token: t[7] for token, t in elements.items()}
    for token, up, kind, vector, _, _, place, words in tokens:
        if kind != 4:
            continue
        classes.setdefault(vector, []).append((place, token))
        while up in elements:  # template text is no data
            data[up] -= words
            up = elements[up][1]
    blocks = {token: (k, i) for k, members in enumerate(classes[v] for v in sorted(classes)) for i, (_, token) in enumerate(sorted(members))}
    page = by_token.get((0, 0))
    if page is None:
        return Template()
    whole = (page[7] - sum(t[7] for t in tokens if t[2] == 4)) / page[4]
    depth: dict[int, tuple[int, bool]] = {}

    def place_of(token: int) -> tuple[int, bool]:
        """Depth, and whether an article element is around."""
        path = []
        while token in elements and token not in depth:
            path.append(token)
            token = elements[token][1]
        deep, below = depth.get(token, (0, False)) if token in elements else (0, False)
        below = below or (token in elements and elements[token][2] == 2)
        for t in reversed(path):
            deep += 1
            depth[t] = (deep, below)
            below = below or elements[t][2] == 2
        return depth[path[0]] if path else depth[token]

    slots = {}
    for token, (_, _, kind, _, pages, count, _, _) in elements.items():
        deep, below = place_of(token)
        if kind in (1, 2) and count == pages and not below and data[token] > 0 and data[token] / pages >= share * whole:
            slots[token] = deep
    return Template(slots, blocks)


def extract(page: str | None, template: Template | None = None) -> str:
    """Main text of a page, with its host's template if there is one."""
    p, template = parse(page), template or Template()
    shown = [i for i, e in enumerate(p.at) if not p.dropped[e]]
    shown = [i for i in shown if not p.marked[p.at[i]]] or shown
    if any(p.main[p.at[i]] for i in shown):
        return " ".join(p.text[i] for i in shown if p.main[p.at[i]])
    depth, flat = [0] * len(p.name), [True] * len(p.name)  # of the innermost slot around an element; is it the body?
    for e in range(1, len(p.name)):
        own = template.slots.get(p.token[e], 0)
        depth[e], flat[e] = (own, p.name[e] in ("html", "body")) if own else (depth[p.parent[e]], flat[p.parent[e]])
    best = max((depth[p.at[i]] for i in shown), default=0)
    slot = [i for i in shown if depth[p.at[i]] == best]
    known = template.valid(p)
    if best and not any(flat[p.at[i]] for i in slot):
        # A title of the page's own may stand before its slot.
        own = [i for i in shown if depth[p.at[i]] == best or (p.block[i] not in known and p.name[_around(p, p.at[i])] == "h1")]
    else:
        own = [i for i in shown if p.block[i] not in known]
    return " ".join(p.text[i] for i in own or shown)


def templates(pages: DataFrame, *, url: str = "url", page: str = "html", share: float = SHARE, least: int = LEAST) -> DataFrame:
    """(host, slots, blocks) of the hosts that have a template.

    A token counts if a ``share`` of the host's pages with markup hold it, and at least
    ``least`` pages: what fewer pages show can't be told from an article.
    """
    host = split_url(F.col(url))[0]

    def count(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for start in range(0, len(frame), 500):
                rows, part = [], frame.iloc[start : start + 500]
                for at, uid, body in zip(part["host"], part["uid"], part["html"], strict=True):
                    for token, up, kind, n, place, words in occurrences(body):
                        rows.append((at, token, up, kind, xxhash.xxh64_intdigest(f"{uid}:{n}") >> 16, n, place, words))
                yield pd.DataFrame(rows, columns=["host", "token", "up", "kind", "vector", "n", "place", "words"])

    slim = pages.select(host.alias("host"), F.monotonically_increasing_id().alias("uid"), F.coalesce(F.col(page), F.lit("")).alias("html"))
    seen = slim.mapInPandas(count, "host string, token long, up long, kind int, vector long, n long, place long, words long")
    sums = [F.sum(F.col("vector").cast("decimal(38,0)")).alias("vector"), F.count(F.lit(1)).alias("pages"), *[F.sum(c).alias(c) for c in ("n", "place", "words")]]
    vectors = cut(seen.groupBy("host", "token", "up", "kind").agg(*sums).where(F.col("pages") >= least))
    hosts = vectors.where("kind = 0").select("host", F.col("pages").alias("all_pages"))
    held = vectors.join(hosts, "host").where(F.col("pages") >= F.lit(share) * F.col("all_pages"))
    token = F.struct("token", "up", "kind", F.col("vector").cast("string").alias("vector"), "pages", "n", (F.col("place") / F.col("pages")).alias("place"), "words")
    few = held.groupBy("host").agg(F.collect_list(token).alias("tokens"))

    @F.pandas_udf("slots array<struct<token:long,depth:int>>, blocks array<struct<token:long,class:int,place:int>>")
    def run(every: pd.Series) -> pd.DataFrame:
        got = [deduce([tuple(t.values()) for t in tokens]) for tokens in every]
        slots = [[{"token": k, "depth": d} for k, d in t.slots.items()] for t in got]
        return pd.DataFrame({"slots": slots, "blocks": [[{"token": k, "class": c, "place": i} for k, (c, i) in t.blocks.items()] for t in got]})

    return few.select("host", run("tokens").alias("t")).select("host", "t.slots", "t.blocks")


def main_text(pages: DataFrame, *, page_id: str = "page_id", url: str = "url", page: str = "html", share: float = SHARE, least: int = LEAST) -> DataFrame:
    """page_id, url, text and n_chars of every page.

    A null page has empty text, a null url belongs to the host without a name. Repeated
    rows stay, a host with fewer than ``least`` pages has no template and is read by its
    elements alone, an empty table gives an empty result, other columns are not read.
    Templates are broadcast if they hold at most ``MOST_SENT`` tokens; beyond it pages
    are joined to them by host and salt, so that a large host is split.
    """
    known = cut(templates(pages, url=url, page=page, share=share, least=least))
    host = split_url(F.col(url))[0]
    rows = pages.select(F.col(page_id).alias("page_id"), F.col(url).alias("url"), host.alias("host"), F.col(page).alias("html"))
    sent = known.agg(F.count(F.lit(1)) + F.coalesce(F.sum(F.size("blocks") + F.size("slots")), F.lit(0))).first()[0]
    if sent <= MOST_SENT:
        rows = rows.join(F.broadcast(known), "host", "left")
    else:
        salted = known.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        rows = rows.withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int")).join(salted, ["host", "salt"], "left")
    packed = F.when(F.col("slots").isNotNull(), F.to_json(F.struct("slots", "blocks")))

    @F.pandas_udf("string")
    def run(bodies: pd.Series, packs: pd.Series) -> pd.Series:
        made: dict[str | None, Template | None] = {None: None}
        for s in packs.unique():
            if s is not None and s not in made:
                t = json.loads(s)
                made[s] = Template({s["token"]: s["depth"] for s in t["slots"]}, {b["token"]: (b["class"], b["place"]) for b in t["blocks"]})
        return pd.Series([extract(b, made[t]) for b, t in zip(bodies, packs, strict=True)], dtype=object)

    got = rows.select("page_id", "url", run("html", packed).alias("text"))
    return got.withColumn("n_chars", F.char_length("text").cast("bigint"))
