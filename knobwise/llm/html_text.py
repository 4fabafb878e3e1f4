"""Main text of web pages by consensus paths of a host.

Every page is parsed to its containers, which are scored by the text they hold
themselves and, less, by that of the containers inside. Each page votes for the
generalised tag-class path of its best container; the votes of a host are counted
in Spark, and all pages of the host are extracted again from all containers on the
winning path. A page without that path keeps its own best containers, as does one
that would lose text of theirs.
"""

from __future__ import annotations

import functools
import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut, slices, table

TOKEN = re.compile(r"<!--.*?(?:--!?>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^\"'>]|\"[^\"]*\"|'[^']*')*)>|<[!?/][^>]*>", re.S)
ATTRIBUTE = re.compile(r"([^\s\"'>/=]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
WORD = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")
#: Kinds of elements.
RAW = {"script", "style", "noscript", "template", "textarea", "iframe", "title", "svg", "math", "object", "noembed", "noframes", "xmp"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
INLINE = {
    "a", "abbr", "acronym", "b", "bdi", "bdo", "big", "br", "cite", "code", "data", "del", "dfn", "em", "font", "i", "img", "ins", "kbd", "label", "mark", "q",
    "rp", "rt", "ruby", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr",
}
CONTAINERS = {"html", "body", "main", "article", "section", "div", "td", "center", "blockquote"}
LEFT_OUT = {"nav", "footer", "aside", "form", "button", "select", "head", "menu", "dialog", "audio", "video", "canvas", "fieldset", "datalist"}
LEFT_OUT_ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "form", "dialog", "alert", "alertdialog", "menu", "menubar", "toolbar"}
LEFT_OUT_WORDS = {
    "ad", "ads", "adv", "advert", "adverts", "advertisement", "advertising", "adsense", "banner", "breadcrumb", "breadcrumbs", "comment", "comments", "consent", "cookie", "cookies",
    "disqus", "footer", "gdpr", "login", "masthead", "menu", "modal", "nav", "navbar", "navigation", "newsletter", "notice", "notices", "notification", "overlay", "pager", "pagination",
    "popup", "promo", "promoted", "promotion", "recommended", "related", "replies", "respond", "share", "sharing", "sidebar", "signup", "skip", "social", "sponsor", "sponsored", "subscribe", "toolbar", "topbar", "widget",
}
#: What may stand beside one of these words in a class or id without changing its sense; has-sidebar, share-price and social-policy are other things.
BESIDE = {
    "area", "bar", "block", "blocks", "bottom", "box", "btn", "button", "buttons", "col", "column", "container", "entry", "fixed", "form", "global", "group", "holder", "icon", "icons", "inline", "inner", "item", "items", "js", "left", "link", "links", "list",
    "main", "mobile", "outer", "page", "panel", "post", "posts", "primary", "right", "secondary", "section", "site", "sticky", "tertiary", "title", "top", "wp", "wrap", "wrapper",
}
#: Never left out by what they are called or by being hidden: the page, its text, and headings, whose ids are made from their words.
STAYS = {"html", "body", "main", "article"}
HEADINGS = {"h1", "h2", "h3", "h4", "h5", "h6"}
#: Left out by their kind, unless the page has no text but in them or in what is left out by name.
AROUND = {"form", "fieldset", "dialog"}
#: Left out only outside an article or main element, where they belong to the page and not to the text.
PAGE_LEVEL = {"header"}
#: Elements whose end tag is often missing, and the start tags that end them.
ENDS = {"p": {"p", "div", "ul", "ol", "h1", "h2", "h3", "h4", "h5", "h6", "table", "section", "article", "blockquote", "pre", "form"}, "li": {"li"}, "td": {"td", "th", "tr"}, "th": {"td", "th", "tr"}, "tr": {"tr"}, "dd": {"dd", "dt"}, "dt": {"dd", "dt"}, "option": {"option"}}
#: A container stands for a wider one only with this share of its text; inside an article nothing is left behind.
LEAST_SHARE = 0.9
#: What the winning path must hold against own containers that lie elsewhere on the page: there the host's vote tells text from the rest.
ELSEWHERE_SHARE = 0.2
#: Elements that hold the whole page, with what surrounds its text.
WHOLE_PAGE = {"html", "body"}


@functools.lru_cache(65536)
def _left_out(name: str, inside: bool) -> bool:
    """Whether a whole class or id names what is no main text: a word of the list, with nothing beside it but BESIDE, single letters and digits."""
    words = {w.lower() for w in WORD.findall(name)}
    named = words & LEFT_OUT_WORDS or (not inside and words & PAGE_LEVEL)
    return bool(named) and all(w in LEFT_OUT_WORDS or w in PAGE_LEVEL or w in BESIDE or len(w) == 1 for w in words)


class Page:
    """Containers of a page and its blocks of text."""

    def __init__(self, source: str):
        #: Per container: parent, generalised path; -1 is above the root.
        self.parent: list[int] = []
        self.path: list[str] = []
        #: Per block of text: innermost container, whether it is left out, text, whether most of it is links.
        self.blocks: list[tuple[int, bool, str, bool]] = []
        self._parse(source, True)
        if self.blocks and all(out for _, out, _, _ in self.blocks):
            self.parent, self.path, self.blocks = [], [], []
            self._parse(source, False)

    def _parse(self, source: str, strict: bool) -> None:
        """Containers and blocks; without ``strict``, names and hiding leave nothing out, and neither do the kinds in AROUND."""
        stack: list[tuple[str, int, bool, bool, bool]] = []  # tag, and what holds outside it
        container, out, inside, mute = -1, False, False, False  # mute: in an inline element that is left out
        run: list[str] = []
        link, linked = False, 0  # in a link; characters of links in the run

        def end_block() -> None:
            nonlocal link, linked
            if run:
                raw = "".join(run)
                run.clear()
                text = " ".join((html.unescape(raw) if "&" in raw else raw).split())
                if text:
                    self.blocks.append((container, out, text, 2 * linked > len(raw)))
            link, linked = False, 0

        at, n = 0, len(source)
        while at < n:
            m = TOKEN.search(source, at)
            if m is None:
                if not mute:
                    run.append(source[at:])
                break
            if m.start() > at and not mute:
                run.append(source[at : m.start()])
                if link:
                    linked += m.start() - at
            at = m.end()
            tag = m[2]
            if tag is None:
                continue
            tag = tag.lower()
            if tag == "a":
                link = not m[1]
            if m[1]:
                if tag in INLINE:
                    if tag != "br":
                        for k in range(len(stack) - 1, -1, -1):
                            if stack[k][0] == tag:
                                _, container, out, inside, mute = self._pop(stack, k)
                                break
                            if stack[k][0] not in INLINE:
                                break
                    continue
                end_block()
                for k in range(len(stack) - 1, -1, -1):
                    if stack[k][0] == tag:
                        _, container, out, inside, mute = self._pop(stack, k)
                        break
                continue
            if tag in RAW:
                if not m[3].endswith("/"):
                    close = re.compile(f"</{re.escape(tag)}\\b[^>]*>", re.I).search(source, at)
                    at = close.end() if close else n
                if tag not in INLINE:
                    end_block()
                continue
            if tag == "br":
                run.append(" ")
                continue
            if tag in VOID:
                if tag not in INLINE:
                    end_block()
                continue
            names, gone = self._attributes(tag, m[3], inside) if m[3].strip() else ("", False)
            gone = gone and strict
            if tag in INLINE:
                if gone or mute:
                    stack.append((tag, container, out, inside, mute))
                    mute = True
                continue
            end_block()
            while stack and stack[-1][0] in ENDS and tag in ENDS[stack[-1][0]]:
                _, container, out, inside, mute = self._pop(stack, len(stack) - 1)
            stack.append((tag, container, out, inside, mute))
            inside = inside or tag in ("article", "main")
            out = out or gone or (tag in LEFT_OUT and (strict or tag not in AROUND)) or (tag in PAGE_LEVEL and not inside)
            if tag in CONTAINERS:
                above = self.path[container] + ">" if container >= 0 else ""
                self.parent.append(container)
                self.path.append(above + tag + names)
                container = len(self.path) - 1
        end_block()

    @staticmethod
    def _pop(stack: list, k: int) -> tuple[str, int, bool, bool, bool]:
        state = stack[k]
        del stack[k:]
        return state

    @staticmethod
    def _attributes(tag: str, text: str, inside: bool) -> tuple[str, bool]:
        """Classes for the path, with digits made alike; whether the element is no main text."""
        classes, gone, seen = "", False, set()
        for name, a, b, c in ATTRIBUTE.findall(text):
            name, value = name.lower(), a or b or c
            if name in seen:  # the first of equal names counts
                continue
            seen.add(name)
            if name == "hidden" or (name == "aria-hidden" and value.lower() == "true") or (name == "style" and re.search(r"display\s*:\s*none", value, re.I)):
                gone = True
            elif name == "role":
                gone |= value.lower() in LEFT_OUT_ROLES
            elif name in ("class", "id"):
                gone |= tag not in HEADINGS and any(_left_out(x, inside) for x in value.split())
                if name == "class":
                    classes = "".join("." + re.sub(r"\d+", "#", x) for x in sorted(set(value.split())))
        return classes, gone and tag not in STAYS

    def scores(self) -> list[float]:
        """Text that each container holds, halved with each container in between; articles count more."""
        total = [0.0] * len(self.path)
        for container, out, text, _ in self.blocks:
            share = float(len(text))
            while not out and container >= 0 and share >= 1:
                total[container] += share
                share /= 2
                container = self.parent[container]
        return [x * (1.5 if self._tag(c) in ("article", "main") else 1.0) for c, x in enumerate(total)]

    def _tag(self, container: int) -> str:
        return self.path[container].rpartition(">")[2].partition(".")[0]

    def _above(self, container: int) -> list[int]:
        """The container and all around it, innermost first."""
        out = []
        while container >= 0:
            out.append(container)
            container = self.parent[container]
        return out

    def prose(self) -> list[int]:
        """Characters of main text in each container, without blocks of links."""
        total = [0] * len(self.path)
        for container, out, text, links in self.blocks:
            if container >= 0 and not out and not links:
                total[container] += len(text)
        for c in range(len(total) - 1, -1, -1):
            if self.parent[c] >= 0:
                total[self.parent[c]] += total[c]
        return total

    def lift(self, container: int) -> int:
        """The widest container below the page's body that this one can't stand for, as too much text lies beside it."""
        prose, chain = self.prose(), self._above(container)
        in_article = [self._tag(c) == "article" for c in chain]
        for k in range(1, len(chain)):
            if self._tag(chain[k]) in WHOLE_PAGE:
                break
            if prose[container] < (1 if any(in_article[k:]) else LEAST_SHARE) * prose[chain[k]]:
                container = chain[k]
        return container

    def within(self, containers: set[int]) -> list[str]:
        """Blocks of main text in the containers, in page order; of the whole page for none."""
        inside = [False] * len(self.path)
        for i in range(len(self.path)):
            inside[i] = i in containers or (self.parent[i] >= 0 and inside[self.parent[i]])
        return [t for c, out, t, _ in self.blocks if not out and (not containers or (c >= 0 and inside[c]))]

    def best(self) -> tuple[int, float]:
        """The best container (the first of equals), lifted, and its score before; -1 where there is none."""
        s = self.scores()
        at = max(range(len(s)), key=s.__getitem__, default=-1)
        return (self.lift(at), s[at]) if at >= 0 and s[at] > 0 else (-1, 0.0)

    def along(self, path: str, s: list[float]) -> set[int]:
        """All containers on a path that hold text; what holds them together below the page's body, if text lies beside them."""
        same = [i for i, p in enumerate(self.path) if p == path and s[i] > 0]
        if not same:
            return set()
        common = self._above(same[0])
        for i in same[1:]:
            around = set(self._above(i))
            common = [c for c in common if c in around]
        return {self.lift(common[0])} if common and self._tag(common[0]) not in WHOLE_PAGE else set(same)

    def extract(self, winner: str | None) -> str:
        """Main text from the winning path, or from the page's own best containers."""
        own, _ = self.best()
        s = self.scores()
        mine = self.along(self.path[own], s) if own >= 0 else set()
        text = self.within(mine)
        if winner is not None and (own < 0 or self.path[own] != winner):
            theirs = self.along(winner, s)
            if theirs:
                other = self.within(theirs)
                nested = any(not mine.isdisjoint(self._above(c)) for c in theirs) or any(not theirs.isdisjoint(self._above(c)) for c in mine)
                if sum(map(len, other)) >= (LEAST_SHARE if nested else ELSEWHERE_SHARE) * sum(map(len, text)):
                    text = other
        return "\n\n".join(text)


def host_of(url: Column) -> Column:
    """Lower-case host of a URL; empty for null or what has none."""
    return F.lower(F.coalesce(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]*)", 1), F.lit("")))


#: Hosts up to which the winning paths are broadcast; beyond it they are joined by host.
BROADCAST_HOSTS = 100_000


def host_paths(pages: DataFrame, html_col: str = "html", url_col: str = "url") -> DataFrame:
    """(host, path): the path that most pages of a host vote for; ties go to the higher sum of scores, then to the first path."""

    def votes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "html", 4 << 20):
                paths, scores = [], []
                for h in batch.column("html").to_pylist():
                    page = Page(h or "")
                    at, score = page.best()
                    paths.append(page.path[at] if at >= 0 else None)
                    scores.append(score)
                yield pa.RecordBatch.from_arrays([batch.column("host"), pa.array(paths, pa.string()), pa.array(scores, pa.float64())], ["host", "path", "score"])

    voted = pages.select(host_of(F.col(url_col)).alias("host"), F.col(html_col).alias("html")).mapInArrow(votes, "host string, path string, score double")
    counted = voted.where("path is not null").groupBy("host", "path").agg(F.count("*").alias("n"), F.sum(F.round("score", 0).cast("long")).alias("s"))
    order = F.row_number().over(Window.partitionBy("host").orderBy(F.desc("n"), F.desc("s"), "path"))
    return counted.withColumn("nth", order).where("nth = 1").select("host", "path")


def extract_pages(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """id_col, url_col, text and n_chars for every row of pages.

    The whole page is read, whatever its length. Null or empty HTML, and pages
    without main text, give the empty text. A null URL belongs to the empty host.
    Repeated rows stay and get equal results. The table of winning paths is
    broadcast up to BROADCAST_HOSTS hosts, beyond that pages are joined by host.
    """
    winners = cut(host_paths(pages, html_col, url_col))
    few = winners.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "html", 4 << 20):
                texts = [Page(h or "").extract(w) for h, w in zip(batch.column("html").to_pylist(), batch.column("path").to_pylist(), strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["id", "url", "text", "n_chars"])

    rows = pages.select(F.col(id_col).alias("id"), F.col(url_col).alias("url"), host_of(F.col(url_col)).alias("host"), F.col(html_col).alias("html"))
    joined = rows.join(F.broadcast(winners) if few else winners, "host", "left").select("id", "url", "html", "path")
    out = joined.mapInArrow(work, f"id {pages.schema[id_col].dataType.simpleString()}, url string, text string, n_chars long")
    return out.withColumnsRenamed({"id": id_col, "url": url_col})


def op6_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The main text of every page; empty where there is none or html is null."""
    return extract_pages(table(spark, sf_dir, "pages")).select("page_id", "url", "text", "n_chars")
