"""Main text of web pages by scoring the element tree.

One pass over the markup builds the elements and their text blocks. A block of some length is worth one point, one for
each comma and up to three for its length; its container gets all of them, the next ancestor half, further ones less.
An element's points are lowered by the share of its text that is link text, and raised or lowered by its name and tag.
The best container is kept, with those of its siblings that score near it or are plain paragraphs of prose.

Tags are read by state: unquoted attribute values may hold quotes, quoted ones may hold `>`, and a quote that never
ends takes its value up to the next `>`. `<` before anything but a letter, `/`, `!` or `?` is text. Elements may nest to
any depth; unclosed ones end with their parents and an end tag without its element is ignored. A tag or comment that
the page's end cuts off is dropped, as are elements that are never part of an article: by tag, or by a class, id or role
that names one (STRONG). Names that may also be an article's own (WEAK) lower a container's points; inside the chosen one
they only remove what is mostly links.

Null, empty or text-free pages give an empty text; so does a page whose text is all outside. Equal pages, and repeated
rows of one id, give equal texts, one row each; a null id or url is returned as null. Of containers with equal points
the first in page order is taken. Other columns of the table, whatever their names, are left out. Every page is read
whole, in time linear in its length.
"""

from __future__ import annotations

import html as _html
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.llm.common import map_batches, table

TAG = re.compile(r"(/?)([a-zA-Z][^\s/>]*+)")
ATTRIBUTE = re.compile(r"[\s/]*+(?:(>)|([^\s/>][^\s/>=]*+)(?:\s*+=\s*+(?:([\"'])|([^\s>]*+)))?+)")
#: Fixed lists of the markup language.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style title textarea noscript iframe noembed noframes xmp".split())
BLOCKS = frozenset(
    "html body main article section div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table thead tbody tfoot tr td th caption blockquote pre"
    " figure figcaption address details summary center fieldset header footer nav aside form hr menu dialog hgroup search".split()
)
DROPPED = frozenset(
    "script style noscript template title head nav header footer aside form button select option optgroup datalist textarea input"
    " label iframe object embed svg canvas audio video map menu dialog search noembed noframes xmp".split()
)
CLOSES = {"li": ("li", "ul ol menu"), "dt": ("dt dd", "dl"), "dd": ("dt dd", "dl"), "tr": ("tr td th", "table"), "td": ("td th", "tr table"), "th": ("td th", "tr table")}
CLOSES = {k: (("p", *ends.split()), scope.split()) for k, (ends, scope) in CLOSES.items()}
#: Elements that a start tag inside of them does not end with a paragraph around them.
FENCES = ("button", "object", "select", "svg", "template", "canvas", "audio", "video")
#: Names (class, id, role) of what is never the article, and of what may be a part of it.
STRONG = re.compile(
    r"(?:^|[\s_-])(?:ads?|adv|adverts?|advertis\w*|adsense|sponsor\w*|promo\w*|banner|nav\w*|menu\w*|breadcrumbs?|header|masthead|topbar|footer|sidebar"
    r"|aside|comments?|commentlist|respond|replies|disqus|cookies?|consent|gdpr|notices?|newsletter|subscri\w*|signup|login|contentinfo|complementary)(?:$|[\s_-])",
    re.I,
)
WEAK = re.compile(
    r"(?:^|[\s_-])(?:foot|side|rail|widget\w*|related|recommend\w*|outbrain|share\w*|sharing|social|reply|alert|popup|modal|overlay|search\w*"
    r"|pagination|pager|toolbar|skip|copyright|legal|disclaimer|tags)(?:$|[\s_-])",
    re.I,
)
#: Names that tell what a layout has or which part of an article this is, not that it is outside ("has-sidebar", "entry-header").
LAYOUT = re.compile(r"(?:has|with|without|no|not|page|layout|site)[_-]|.*[_-](?:wrapper|wrap|layout|container|page)$|(?:article|post|entry|story|content)[_-]+header$", re.I)
INSIDE = re.compile(r"article|body|content|entry|main|page|post|story|text", re.I)
UNSEEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden", re.I)
TAG_POINTS = {"article": 10.0, "main": 5.0, "div": 5.0, "section": 3.0, "pre": 3.0, "td": 3.0, "blockquote": 3.0, "ul": -3.0, "ol": -3.0, "dl": -3.0, "li": -3.0, "address": -3.0}
LEAST = 25
COMMAS = re.compile("[,،、，]")


class _Page:
    """Elements as parallel lists (parent before child) and the blocks of text in page order.

    The stack holds the open blocks, links and dropped elements; `_open_at` has the depths of each tag's open elements
    and `_block_at` those of all blocks, so no end tag has to search the stack."""

    def __init__(self, source: str, by_name: bool = True):
        self._by_name = by_name
        self.parent, self.tag, self.names, self.skip, self.weak = [-1], ["#root"], [""], [False], [False]
        self.blocks: list[tuple[int, str, int]] = []
        self._stack, self._pieces, self._link_chars = [0], [], 0
        self._open_at: dict[str, list[int]] = {}
        self._block_at = [0]
        self._read(source)

    def _flush(self) -> None:
        """End the block of text that is being read; it belongs to the innermost open block."""
        if self._pieces:
            text = " ".join("".join(self._pieces).split())
            if text:
                self.blocks.append((self._stack[self._block_at[-1]], text, min(self._link_chars, len(text))))
            self._pieces, self._link_chars = [], 0

    def _pop_to(self, depth: int) -> None:
        """Close the elements from `depth` up. What is not shown neither ends nor starts a block of text."""
        for at in range(len(self._stack) - 1, depth - 1, -1):
            node = self._stack[at]
            if self._block_at[-1] == at:
                if not self.skip[node]:
                    self._flush()
                self._block_at.pop()
            self._open_at[self.tag[node]].pop()
            del self._stack[at]

    def _open(self, tag: str, attributes: dict[str, str]) -> None:
        names, out, weak = "", tag in DROPPED, False
        if attributes:
            names = " ".join(attributes[k] for k in ("class", "id", "role") if attributes.get(k))
            if names and self._by_name and tag not in ("body", "html", "article", "main"):
                own = [x for x in names.split() if not LAYOUT.match(x)]
                out = out or any(STRONG.search(x) for x in own)
                weak = any(WEAK.search(x) for x in own)
            out = out or "hidden" in attributes or attributes.get("aria-hidden", "").lower() == "true" or bool(UNSEEN.search(attributes.get("style", "")))
        block, above = tag in BLOCKS, self._stack[-1]
        if not (block or out or tag == "a"):
            return
        if tag == "a":
            self._close("a")  # links do not nest
            above = self._stack[-1]
        if not self.skip[above]:
            if block:
                self._flush()
            elif out:
                self._pieces.append(" ")
        out = out or self.skip[above]
        self.parent.append(above)
        self.tag.append(tag)
        self.names.append(names)
        self.skip.append(out)
        self.weak.append(weak)
        self._open_at.setdefault(tag, []).append(len(self._stack))
        if block:
            self._block_at.append(len(self._stack))
        self._stack.append(len(self.tag) - 1)

    def _close(self, tag: str) -> None:
        depths = self._open_at.get(tag)
        if depths and (tag in BLOCKS or depths[-1] > self._block_at[-1]):
            hidden = tag not in BLOCKS and self.skip[self._stack[depths[-1]]]
            self._pop_to(depths[-1])
            if hidden and not self.skip[self._stack[-1]]:
                self._pieces.append(" ")

    def _implied(self, tag: str) -> None:
        """End what the start of a block ends: a paragraph, an item by an item, a cell or a row by the next."""
        fence = max((self._open_at[t][-1] for t in FENCES if self._open_at.get(t)), default=0) if self.skip[self._stack[-1]] else 0
        if tag not in CLOSES:
            if self.tag[self._stack[self._block_at[-1]]] == "p" and self._block_at[-1] > fence:
                self._pop_to(self._block_at[-1])
            return
        ends, scope = CLOSES[tag]
        while True:
            depth, inner = max(((self._open_at[t][-1], t) for t in ends if self._open_at.get(t)), default=(0, ""))
            if depth <= max([fence, *(self._open_at[t][-1] for t in scope if self._open_at.get(t))]):
                return
            self._pop_to(depth)
            if inner != "p":
                return

    def _attributes(self, source: str, at: int) -> tuple[dict[str, str], int]:
        """The attributes from `at` on (the first of a name counts) and the place after the tag (the end: cut off)."""
        found: dict[str, str] = {}
        while m := ATTRIBUTE.match(source, at):
            at = m.end()
            if m[1]:
                return found, at
            value = m[4] or ""
            if quote := m[3]:
                end = source.find(quote, at) if at < self._last[quote] else -1
                if end >= 0:
                    value, at = source[at:end], end + 1
                else:
                    end = source.find(">", at)
                    value, at = (source[at:end], end) if end >= 0 else ("", len(source))
            found.setdefault(m[2].lower(), value)
        return found, len(source)

    def _text(self, text: str) -> None:
        if text and not self.skip[self._stack[-1]]:
            text = _html.unescape(text) if "&" in text else text
            self._pieces.append(text)
            if self._open_at.get("a"):
                self._link_chars += len(text)

    def _read(self, source: str) -> None:
        self._last = {q: source.rfind(q) + 1 for q in "\"'"}  # no quote of this kind from here on
        at, n = 0, len(source)
        while at < n:
            start = source.find("<", at)
            if start < 0:
                self._text(source[at:])
                break
            m = TAG.match(source, start + 1)
            if not m:
                after = source[start + 1 : start + 2]
                if not after or after not in "!?/":
                    self._text(source[at : start + 1])
                    at = start + 1
                    continue
                self._text(source[at:start])
                if source.startswith("<!--", start):
                    quick = source.startswith((">", "->"), start + 4)  # a comment that ends at once
                    stop = source.find(">" if quick else "-->", start + 4)
                    at = stop + (1 if quick else 3) if stop >= 0 else n
                else:
                    stop = source.find(">", start + 2)
                    at = stop + 1 if stop >= 0 else n
                continue
            self._text(source[at:start])
            tag, rest = m[2].lower(), {}
            if source[m.end() : m.end() + 1] == ">":
                at = m.end() + 1
            else:
                rest, at = self._attributes(source, m.end())
                if at == n and source[-1] != ">":
                    break
            if tag in VOID:
                if not self.skip[self._stack[-1]]:
                    if tag == "br":
                        self._pieces.append(" ")
                    elif tag == "hr":
                        self._flush()
            elif m[1]:
                self._close(tag)
            elif tag in RAW:
                stop = re.compile(rf"</{tag}(?=[\s/>])", re.I).search(source, at)
                at = self._attributes(source, stop.end())[1] if stop else n
            else:
                if tag in BLOCKS:
                    self._implied(tag)
                self._open(tag, rest)
        self._pop_to(1)
        self._flush()


def main_blocks(source: str | None) -> list[str]:
    """The blocks of a page's main text, in page order."""
    page = _Page(source or "")
    if not page.blocks and source:
        page = _Page(source, by_name=False)  # a name must not take the whole page away
    if not page.blocks:
        return []
    n = len(page.tag)
    points, chars, links, marked = [0.0] * n, [0] * n, [0] * n, [False] * n
    long_enough = any(len(t) >= LEAST and lk < len(t) / 2 for _, t, lk in page.blocks)
    for node, text, linked in page.blocks:
        chars[node] += len(text)
        links[node] += linked
        if len(text) < LEAST and long_enough or linked > len(text) / 2:
            continue
        worth = 1.0 + len(COMMAS.findall(text)) + min(3.0, len(text) // 100)
        up = page.parent[node] if page.tag[node] in ("p", "h1", "h2", "h3", "h4", "h5", "h6", "pre", "li", "td", "dd", "dt", "blockquote") else node
        level = 0
        while up > 0 and level < 6:
            points[up] += worth / (1, 2, 6, 9, 12, 15)[level]
            marked[up] = True
            up, level = page.parent[up], level + 1
        if not level:
            points[0] += worth
            marked[0] = True
    for node in range(n - 1, 0, -1):
        chars[page.parent[node]] += chars[node]
        links[page.parent[node]] += links[node]

    def score(node: int) -> float:
        bonus = TAG_POINTS.get(page.tag[node], 0.0) + (5.0 if INSIDE.search(page.names[node]) else 0.0)
        return (points[node] + bonus - (8.0 if page.weak[node] else 0.0)) * (1.0 - links[node] / max(chars[node], 1))

    able = [i for i in range(n) if marked[i] and not page.skip[i]]
    if not able:
        return [t for _, t, lk in page.blocks if lk <= len(t) / 2]
    best = max(able, key=lambda i: (score(i), -i))
    up = best
    while up > 0:  # the whole article that the best container is part of
        if page.tag[up] in ("article", "main"):
            best = up
            if page.tag[up] == "article":
                break
        up = page.parent[up]
    top, keep = score(best), [False] * n
    keep[best] = True
    if page.tag[best] not in ("article", "main"):
        for i in range(1, n):
            if i != best and page.parent[i] == page.parent[best] and not page.skip[i] and not page.weak[i] and chars[i]:
                density = links[i] / chars[i]
                near = marked[i] and score(i) >= max(10.0, 0.2 * top)
                prose = page.tag[i] in ("p", "h1", "h2", "h3", "pre", "blockquote") and (density < 0.25 if chars[i] > 80 else density == 0)
                keep[i] = near or prose
    for i in range(1, n):
        keep[i] = (keep[i] or (keep[page.parent[i]] if page.parent[i] > 0 or keep[0] else False)) and not page.skip[i]
        if keep[i] and i != best and (page.tag[i] in ("ul", "ol") and links[i] > 0.8 * chars[i] or page.weak[i] and links[i] > 0.5 * chars[i]):
            keep[i] = False
    return [t for node, t, _ in page.blocks if keep[node]]


def main_text(source: str | None) -> str:
    return "\n\n".join(main_blocks(source))


def extract(pages: DataFrame, html: str = "html", key: str = "page_id", url: str = "url") -> DataFrame:
    """page_id, url, text (empty if none), n_chars (code points) of every page."""

    def work(batch):
        texts = [main_text(x) for x in batch.column(2).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    def cut(batch):
        step = max(1, int(batch.num_rows * (8 << 20) / max(batch.nbytes, 1)))
        for at in range(0, batch.num_rows, step):
            yield from work(batch.slice(at, step))

    return map_batches(pages.select(F.col(key).cast("long").alias("page_id"), F.col(url).alias("url"), F.col(html).alias("html")), cut, "page_id long, url string, text string, n_chars long")


def op7_html_main(spark, sf_dir):
    return extract(table(spark, sf_dir, "pages"))
