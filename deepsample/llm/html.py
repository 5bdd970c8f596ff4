"""Main text of HTML pages by tree scoring.

One forward pass reads tags as HTML does (a quote opens a value only after an equals sign) into a tree of block elements that
tolerates missing and stray end tags; inline elements only mark links and hidden text. Paragraphs pass points for
their length and commas to the containers around them, fewer the farther those are, and a container's points are
discounted by the share of its text inside links. The best container is kept with those of its siblings that score
well beside it, hold long prose with few links, or head it.

Elements that are not the article (navigation, footers, adverts, notices, forms, reader comments ..) are known by their tag,
role, names or heading. Such a mark does not decide alone: an element that holds half of the page's prose together
with its headline, article or main element is a wrapper and stays. If what is left is next to nothing, names no longer count,
and at last no mark does. Every step is linear in the page: sums pass from child to parent once, in reverse order.

The weights of the score (25 characters, 100 for a point, a fifth of the best for siblings ..) are the usual ones of this method.

Defined cases: null and empty html give the empty text; a page whose paragraphs are all too short to score falls
back to its article or main element, then to the whole body; a tag cut off by the end of the page is dropped, and a quote that
never closes ends with its word; equal rows give equal results.
"""

from __future__ import annotations

import html as entities
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

common.by_value(__name__)

# Element names of HTML by their role here, and words that name what is not the article.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
RAW = set("script style title textarea noscript iframe noembed noframes xmp".split())
MUTED = set("button select option svg object canvas audio video datalist".split())
BLOCKS = set("html body head template article main section div header p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table thead tbody tfoot tr td th caption blockquote pre figure figcaption address hr center fieldset details summary hgroup nav footer aside form dialog menu".split())
HEADINGS = {"h1", "h2", "h3", "h4", "h5", "h6"}
PARAGRAPHS = HEADINGS | {"p"}
SCORED = {"p", "pre", "blockquote", "td", "dd", "div", "section", "article", "main", "li", "figcaption"}
CONTAINERS = {"article", "main", "section", "div", "body", "td", "blockquote", "html", "table", "tbody", "tr", "ul", "ol", "figure"}
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "tbody": {"tr", "td", "th", "thead", "tbody"}}
LIMITS = {"li": {"ul", "ol", "menu", "table"}, "td": {"table"}, "th": {"table"}, "tr": {"table"}, "tbody": {"table"}, "p": {"table"}}
BESIDE = set("nav footer aside dialog menu".split())
PRIOR = {"article": 10.0, "main": 8.0, "section": 2.0, "div": 3.0, "td": 2.0}
UNLIKELY = set("ad ads advert advertisement advertising adverts banner breadcrumb breadcrumbs footer masthead menu modal nav navbar navigation newsletter notice notices pager pagination popup promo promotion promoted recommended related rss share sharing shares sidebar sidebars signup social sponsor sponsored subscribe subscription toolbar widget consent cookie cookies gdpr alert".split())
TALK = set("comment comments disqus replies reply respond responses shoutbox".split())
ADVERTS = {"ad", "ads", "advert", "sponsored", "promo"}
LIKELY = set("article body content entry main page post story text blog".split())
UNLIKELY_ROLES = {"navigation", "banner", "complementary", "contentinfo", "search", "dialog", "alert", "menu", "menubar"}
TALK_HEADINGS = r"\W*\d*\W*(?:(?:reader|user|leser)\W*)?(?:comments?|commentaires?|kommentare?|comentarios?|leave a (?:reply|comment))\W*\d*\W*"

MIN_LENGTH, SIBLING_SHARE, MAX_LEVELS = 25, 0.2, 4
WRAPPER_SHARE, LITTLE_SHARE, LAYOUT_SHARE = 0.5, 0.1, 0.8
#: Marks of elements: not marked, beside the article by tag or role, by name, reader comments, never text.
PLAIN, ASIDE, NAMED, COMMENTS, NEVER = range(5)


class Node:
    __slots__ = ("tag", "parent", "names", "mark", "box", "points", "letters", "linked", "prose", "headed", "out", "kept")

    def __init__(self, tag, parent, names=frozenset(), mark=PLAIN):
        self.tag, self.parent, self.names, self.mark = tag, parent, names, mark
        self.box = self if tag in CONTAINERS else parent and parent.box
        self.points, self.letters, self.linked, self.prose, self.headed, self.out, self.kept = None, 0, 0.0, 0.0, False, False, False


def _patterns():
    return (
        re.compile(r"<(?:(/?)([a-zA-Z][^\s/>]*)|([!?/]))"),
        re.compile(r"[\s/]*([^\s/>][^\s/>=]*)(\s*=\s*)?"),
        re.compile(r"[^\s>]*"),
        re.compile(r"[a-z]+"),
        {t: re.compile(rf"</{t}(?=[\s/>])", re.I) for t in RAW},
        re.compile(TALK_HEADINGS, re.I),
    )


class Page:
    """nodes in the order of their start tags; runs: [block, text parts, characters in links], in page order."""

    def __init__(self, html: str):
        self.root = Node("html", None)
        self.nodes, self.runs = [self.root], []
        self._stack, self._open = [self.root], {}
        self._link, self._mute = 0, None  # stack depth where a link began; (tag, nested, depth) of hidden inline text
        self._fresh = True
        self._read(html)

    # tags ------------------------------------------------------------------------------------------------------
    def _attributes(self, html: str, pos: int, endless: set[str]) -> tuple[dict[str, str] | None, int]:
        """Attributes from pos and the place after the tag's end; None if the page ends first."""
        _, name_at, bare, *_ = common.worker_cache("html_patterns", _patterns)
        found: dict[str, str] = {}
        while m := name_at.match(html, pos):
            pos, value = m.end(), ""
            if m[2]:
                quote = html[pos : pos + 1]
                end = -1
                if quote in ('"', "'") and quote not in endless:
                    end = html.find(quote, pos + 1)
                    if end < 0:
                        endless.add(quote)
                if end >= 0:
                    value, pos = html[pos + 1 : end], end + 1
                elif quote != ">":
                    v = bare.match(html, pos)
                    value, pos = v[0].lstrip("\"'"), v.end()
            found.setdefault(m[1].lower(), value)
        end = html.find(">", pos)
        return (found, end + 1) if end >= 0 else (None, len(html))

    def _read(self, html: str) -> None:
        tag_at, _, _, _, raw_end, _ = common.worker_cache("html_patterns", _patterns)
        pos, begun, n, endless = 0, 0, len(html), set()
        while m := tag_at.search(html, pos):
            if m.start() > begun:
                self._text(html[begun : m.start()])
            pos = m.end()
            if m[3]:  # comment, declaration, or an end tag without a name
                if html.startswith("<!--", m.start()):
                    short = next((s for s in ("<!-->", "<!--->") if html.startswith(s, m.start())), None)
                    end = m.start() + len(short) - 3 if short else html.find("-->", m.start() + 4)
                    pos = end + 3 if end >= 0 else n
                else:
                    end = html.find(">", pos)
                    pos = end + 1 if end >= 0 else n
                begun = pos
                continue
            tag = m[2].lower()
            if html.startswith(">", pos):
                attributes, pos = {}, pos + 1
            else:
                attributes, pos = self._attributes(html, pos, endless)
            begun = pos
            if attributes is None:
                return
            if m[1]:
                self._end(tag)
                continue
            self._start(tag, attributes)
            if tag in RAW:
                end = raw_end[tag].search(html, pos)
                end = html.find(">", end.end()) if end else -1
                pos = begun = end + 1 if end >= 0 else n
        if begun < n:
            self._text(html[begun:])

    # tree ------------------------------------------------------------------------------------------------------
    def _text(self, raw: str) -> None:
        if self._mute:
            return
        text, here = entities.unescape(raw) if "&" in raw else raw, self._stack[-1]
        if self._fresh or self.runs[-1][0] is not here:
            if text.isspace():
                return
            self.runs.append([here, [], 0])
            self._fresh = False
        self.runs[-1][1].append(text)
        if self._link:
            self.runs[-1][2] += len(text)

    def _pop(self) -> None:
        node = self._stack.pop()
        self._open[node.tag].pop()
        self._fresh = True
        depth = len(self._stack)
        if self._link > depth:
            self._link = 0
        if self._mute and self._mute[2] > depth:
            self._mute = None

    def _end(self, tag: str) -> None:
        if tag == "a":
            self._link = 0
        elif tag == "br":
            self._text("\n")
        if self._mute and self._mute[0] == tag:
            self._mute = (tag, self._mute[1] - 1, self._mute[2]) if self._mute[1] > 1 else None
        places = self._open.get(tag)
        if not places or tag in ("html", "body"):
            return
        if any(self._open.get(x) and self._open[x][-1] > places[-1] for x in LIMITS.get(tag, ())):
            return
        at = places[-1]
        while len(self._stack) > at:
            self._pop()

    def _start(self, tag: str, attributes: dict[str, str]) -> None:
        stack = self._stack
        if self._mute and self._mute[0] == tag:
            self._mute = (tag, self._mute[1] + 1, self._mute[2])
        if tag not in BLOCKS:
            if tag == "br":
                self._text("\n")
            elif tag == "a":
                self._link = len(stack)
            if not self._mute and (tag in MUTED or tag not in RAW and attributes and self._hidden(tag, attributes)):
                self._mute = (tag, 1, len(stack))
            return
        if tag == "html" or tag == "body" and "body" in self._open and self._open["body"]:
            return
        while stack[-1].tag in PARAGRAPHS or stack[-1].tag == "head" or stack[-1].tag in CLOSES.get(tag, ()):
            self._pop()
        self._fresh = True
        if tag == "hr":
            return
        names = frozenset()
        if attributes:
            names = frozenset(common.worker_cache("html_patterns", _patterns)[3].findall((attributes.get("class", "") + " " + attributes.get("id", "")).lower()))
        node = Node(tag, stack[-1], names, self._mark(tag, names, attributes))
        self._open.setdefault(tag, []).append(len(stack))
        stack.append(node)
        self.nodes.append(node)

    @staticmethod
    def _unseen(attributes: dict[str, str]) -> bool:
        return "hidden" in attributes or attributes.get("aria-hidden", "").lower() == "true" or "display:none" in attributes.get("style", "").replace(" ", "").lower()

    def _hidden(self, tag: str, attributes: dict[str, str]) -> bool:
        """Whether an inline element is not to be read."""
        word = common.worker_cache("html_patterns", _patterns)[3]
        return tag != "input" and (self._unseen(attributes) or not ADVERTS.isdisjoint(word.findall((attributes.get("class", "") + " " + attributes.get("id", "")).lower()))) and tag not in VOID

    def _mark(self, tag: str, names: frozenset, attributes: dict[str, str]) -> int:
        if tag in ("head", "template"):
            return NEVER
        if tag in BESIDE or attributes and (self._unseen(attributes) or attributes.get("role", "").lower() in UNLIKELY_ROLES):
            return ASIDE
        if tag == "article":
            return COMMENTS if names & {"comment", "reply"} else PLAIN
        if tag in ("main", "body") or tag in HEADINGS:
            return PLAIN
        if names & TALK:
            return COMMENTS
        if tag == "form" or names & UNLIKELY or "header" in names and not names & LIKELY:
            return NAMED
        if tag == "header" and not any(self._open.get(x) for x in ("article", "main", "section")):
            return NAMED
        return PLAIN


def extract(html: str | None) -> str:
    """The article's blocks, joined by blank lines."""
    if not html:
        return ""
    page = Page(html)
    blocks = [(text, min(linked / max(sum(map(len, parts)), 1), 1.0), node) for node, parts, linked in page.runs if (text := " ".join("".join(parts).split()))]
    if not blocks:
        return ""
    talk = common.worker_cache("html_patterns", _patterns)[5]
    for text, _, node in blocks:
        # A heading such as "12 Comments" names its section, unless that holds the headline too.
        if node.tag in HEADINGS and node.tag != "h1" and len(text) < 40 and node.parent.mark == PLAIN and node.parent.tag in ("section", "div") and talk.fullmatch(text):
            node.parent.mark = COMMENTS
    for ignored in ((), (NAMED,), (NAMED, ASIDE), (NAMED, ASIDE, COMMENTS)):
        text, enough = _article(page, blocks, ignored)
        if text and (enough or ignored):
            return text
    return ""


def _article(page: Page, blocks: list, ignored: tuple[int, ...]) -> tuple[str, bool]:
    """The text, and whether it is more than a small part of what other than marks by name leaves."""
    nodes = page.nodes
    for n in nodes:
        n.points, n.letters, n.linked, n.prose, n.out, n.kept = None, 0, 0.0, 0.0, False, False
        n.headed = n.mark == PLAIN and n.tag in ("article", "main", "h1")
    for n in reversed(nodes[1:]):
        n.parent.headed |= n.headed
    for text, linked, node in blocks:
        if len(text) >= MIN_LENGTH:
            node.prose += len(text) * (1 - linked)
    for n in reversed(nodes[1:]):
        if n.headed or n.mark not in (ASIDE, COMMENTS, NEVER):
            n.parent.prose += n.prose
    total = page.root.prose
    for n in nodes[1:]:  # whether a headline or article lies outside all marked elements
        n.out = n.parent.out or n.mark != PLAIN
    elsewhere = any(not n.out and (n.tag == "h1" or n.prose and (n.tag in ("article", "main") or n.tag != "body" and n.names & LIKELY)) for n in nodes)
    for n in nodes[1:]:
        wrapper = n.prose >= WRAPPER_SHARE * total > 0 and (n.headed or n.mark == NAMED and not elsewhere)
        n.out = n.parent.out or n.mark == NEVER or n.mark != PLAIN and n.mark not in ignored and not wrapper
    left = [b for b in blocks if not b[2].out]
    if not left:
        return "", False
    for text, linked, node in left:
        node.letters += len(text)
        node.linked += linked * len(text)
    for n in reversed(nodes[1:]):
        n.parent.letters += n.letters
        n.parent.linked += n.linked
    density = lambda n: n.linked / n.letters if n.letters else 0.0
    candidates = []
    for text, linked, node in left:
        if len(text) < MIN_LENGTH or node.tag not in SCORED:
            continue
        points = (1 + text.count(",") + text.count("、") + min(len(text) / 100, 3)) * (1 - linked)
        up, level = node.box, 0
        while up is not None and level < MAX_LEVELS:
            if up.points is None:
                up.points = PRIOR.get(up.tag, 0.0) + 5.0 * bool(up.names & LIKELY)
                candidates.append(up)
            up.points += points / (1 if level == 0 else 2 if level == 1 else 3 * level)
            level += 1
            up = up.parent and up.parent.box
    if candidates:
        final = {n: n.points * (1 - density(n)) for n in candidates}
        best = max(candidates, key=final.__getitem__)
        plain = lambda n: n.letters - n.linked
        while best.tag in ("td", "tr", "tbody", "ul", "ol") and best.parent is not None:
            if best.tag == "td" and plain(best) >= LAYOUT_SHARE * plain(best.parent.parent or best.parent):
                break  # a table that lays out the page
            best = best.parent  # else a cell or an item is not a page's article
        # One article is one container: its sections and columns score below it but belong to it.
        up = best.parent
        while up is not None:
            if up.tag in ("article", "main") and density(up) < 0.5:
                best = up
                if up.tag == "article":
                    break
            up = up.parent
        best.kept = True
        for n in nodes if best.parent is not None else ():
            if n.parent is best.parent and n.letters and not n.out:
                prose = n.tag in ("p", "pre", "blockquote") and (n.letters > 80 and density(n) < 0.25 or density(n) == 0)
                n.kept |= prose or n.tag in HEADINGS or final.get(n, 0) >= max(10.0, SIBLING_SHARE * final.get(best, 0))
    else:
        best = next((n for n in nodes if n.tag in ("article", "main") and n.letters), page.root)
        best.kept = True
    for n in nodes[1:]:
        n.kept |= n.parent.kept
    chosen = [(text, linked, node) for text, linked, node in left if node.kept]
    found = sum(len(text) * (1 - linked) for text, linked, _ in chosen)
    enough = found >= LITTLE_SHARE * total or any(n.kept and not n.out and n.tag in ("article", "main", "h1") for n in nodes)
    return "\n\n".join(text for text, _, _ in chosen), enough


def main_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = [extract(h) for h in batch.column(2).to_pylist()]
        lengths = [len(t) for t in texts]
        return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(lengths, pa.int64())], ["page_id", "url", "text", "n_chars"])

    return common.map_batches(rows, per_batch, "page_id long, url string, text string, n_chars long")
