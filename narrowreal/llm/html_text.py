"""Main text of HTML pages: parser events, text-to-tag ratio, Gaussian smoothing, threshold clustering.

The standard library's streaming parser is fed in pieces; its events build a list of blocks (the "lines" of the
page). Each block has its characters, the number of tags seen since the block before, its characters inside links, and the
innermost recorded element around it. Elements that never hold article text (menus, footers, sidebars, scripts, hidden
parts) give no blocks. Other signs of such parts - a form, a page header, a listed word in a class or id, a heading that
announces reader comments - are weak: they hold unless the element has most of the page's text and its article, as a
wrapper does.

Selection: the ratio of characters to tags per block is smoothed with a Gaussian; blocks over the threshold
(the standard deviation of the smoothed ratios) form the content clusters. Short paragraphs between long
ones must not be lost, so the clusters vote for the container they lie in - an article or main element with
most of their characters, else the innermost element with nearly all of them - and every block of that
container is kept, in page order; where no article or main element decides, so are blocks of content clusters outside it
that are not mostly links.

Elements are kept as parent links, so memory and time grow with the page, however deep its elements are nested.

Defined cases: null or empty html gives an empty text; a page without any text gives an empty text; unclosed
tags end where HTML ends them; repeated rows give equal texts; only page_id, url and html are read.
"""

from __future__ import annotations

import math
import re
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame

#: HTML elements by role.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
DROP = frozenset(
    "script style noscript template head title nav footer aside button select option textarea iframe object svg math canvas audio video dialog menu datalist".split()
)
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary table tbody td tfoot th thead tr ul".split()
)
CONTAINER = frozenset("article main section div td body html blockquote".split())
CLOSES_P = BLOCK - frozenset("caption dd dt legend li summary tbody td tfoot th thead tr body html".split())
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
SCOPE = frozenset("ul ol dl table article section main div body html aside nav footer header form".split())
#: Words in class and id attributes, and roles, of parts that are not article text; words before them that tell of a layout instead; reader comments.
NOISE = frozenset(
    "ad ads adv advert adverts advertisement advertising banner sponsor sponsored promo promotion sidebar nav navbar navigation menu breadcrumb breadcrumbs footer masthead cookie cookies consent gdpr notice notices alert popup modal overlay newsletter subscribe subscription signup login share sharing social comment comments replies respond disqus related recommended widget toolbar pagination pager copyright legal disclaimer reactions".split()
)
LAYOUT = frozenset("no has with without have hide hides".split())
READERS = frozenset("comment comments replies respond disqus reactions".split())
NOISE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
_WHITE = re.compile(r"\s+")
_NAME = re.compile(r"[^a-z0-9]+")
_READERS = re.compile(r"(\d+ )?((reader|user|visitor|your)s?'? )?(comments?|reactions|replies|responses)( \(?\d+\)?)?|(leave|post|add) a (comment|reply)", re.I)
PIECE = 1 << 16
PLAIN, WEAK, COMMENTS, OFF = range(4)


def _sign(tag: str, attrs: list) -> int:
    """What an element's attributes say about it."""
    found = PLAIN
    for key, value in attrs:
        value = (value or "").lower()
        if key == "hidden" or key == "aria-hidden" and value == "true" or key == "style" and "display:none" in value.replace(" ", ""):
            return OFF
        if key == "role" and value in NOISE_ROLES:
            found = max(found, WEAK)
        if key in ("class", "id") and tag not in ("html", "body", "article", "main"):
            for name in value.split():
                parts = _NAME.split(name)
                noise = [x for before, x in zip(["", *parts], parts) if x in NOISE and before not in LAYOUT]
                if noise:
                    found = max(found, COMMENTS if not READERS.isdisjoint(noise) else WEAK)
    return found


class Blocks(HTMLParser):
    """Turns parser events into blocks (text, tags before it, element, characters in links) and elements (kind, sign, parent)."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.stack: list[tuple[str, bool, int, bool]] = []  # tag, off, element, within an article
        self.open: dict[str, int] = {}
        self.blocks: list[tuple[str, int, int, int]] = []
        self.kinds, self.signs, self.parents = ["root"], [PLAIN], [-1]
        self.titles: list[int] = []  # elements around first-level headings
        self.filled = {0}  # elements that had a block before
        self.words: list[str] = []
        self.tags = self.links = 0
        self.heading = False

    def _flush(self) -> None:
        if self.words:
            text = _WHITE.sub(" ", "".join(self.words)).strip()
            if text:
                at = self.stack[-1][2] if self.stack else 0
                if self.heading and at not in self.filled and self.kinds[at] in ("section", "div") and _READERS.fullmatch(text):
                    self.signs[at] = COMMENTS
                self.blocks.append((text, self.tags, at, self.links))
                self.filled.add(at)
                self.tags = 0
            self.words, self.links = [], 0

    def _pop_to(self, k: int) -> None:
        self._flush()
        for tag, *_ in self.stack[k:]:
            self.open[tag] -= 1
        del self.stack[k:]

    def _implied_end(self, names, scope) -> None:
        if not any(self.open.get(x) for x in names):
            return
        for k in range(len(self.stack) - 1, -1, -1):
            if self.stack[k][0] in names:
                return self._pop_to(k)
            if self.stack[k][0] in scope:
                return

    def handle_starttag(self, tag, attrs):
        self.tags += 1
        if tag in BLOCK:
            self._flush()
        if tag in CLOSES_P:
            self._implied_end({"p"}, SCOPE)
        if tag in SIBLINGS:
            self._implied_end(SIBLINGS[tag], SCOPE)
        if tag in VOID:
            if tag == "br":
                self.words.append(" ")
            return
        _, off, at, inside = self.stack[-1] if self.stack else ("", False, 0, False)
        sign = _sign(tag, attrs)
        if tag == "form" or tag == "header" and not inside:
            sign = max(sign, WEAK)
        off = off or tag in DROP or sign == OFF
        if not off and (tag in CONTAINER or sign):
            self.kinds.append(tag)
            self.signs.append(sign)
            self.parents.append(at)
            at = len(self.kinds) - 1
        if tag == "h1":
            self.titles.append(at)
        if tag in HEADINGS:
            self.heading = True
        self.stack.append((tag, off, at, inside or tag in ("article", "main")))
        self.open[tag] = self.open.get(tag, 0) + 1

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)

    def handle_endtag(self, tag):
        self.tags += 1
        if tag in BLOCK:
            self._flush()
        if tag in HEADINGS:
            self.heading = False
        if not self.open.get(tag):
            return
        for k in range(len(self.stack) - 1, -1, -1):
            if self.stack[k][0] == tag:
                if tag in BLOCK or tag in DROP:
                    self._pop_to(k)
                else:
                    self.stack.pop(k)
                    self.open[tag] -= 1
                return
            if tag not in BLOCK and self.stack[k][0] in BLOCK:
                return

    def handle_data(self, data):
        if not (self.stack and self.stack[-1][1]):
            self.words.append(data)
            if self.open.get("a"):
                self.links += len(data)


def _sums(parents: list[int], at: list[tuple[int, int]]) -> list[int]:
    """For each element the sum of the amounts within it; elements come after their parents."""
    out = [0] * len(parents)
    for k, amount in at:
        out[k] += amount
    for k in range(len(parents) - 1, 0, -1):
        out[parents[k]] += out[k]
    return out


def without_noise(page: Blocks) -> list[tuple[str, int, int, int]]:
    """The blocks that no element with a sign encloses, but for wrappers: those with most of the text, and the article if there is one."""
    mass = _sums(page.parents, [(e, len(t)) for t, _, e, _ in page.blocks])
    titles = _sums(page.parents, [(e, 1) for e in page.titles])
    articles = _sums(page.parents, [(k, 1) for k, x in enumerate(page.kinds) if x in ("article", "main")])
    off = [False] * len(page.kinds)
    for k in range(1, len(off)):
        if page.signs[k] == PLAIN or off[page.parents[k]]:
            off[k] = off[page.parents[k]]
            continue
        anchors = titles if page.signs[k] == COMMENTS or not articles[0] else articles
        off[k] = not (2 * mass[k] > mass[0] and (anchors[k] > 0 or page.signs[k] == WEAK and not anchors[0]))
    out, tags = [], 0
    for text, n, e, links in page.blocks:
        tags += n
        if not off[e]:
            out.append((text, tags, e, links))
            tags = 0
    return out


def smooth(values: list[float], sigma: float = 1.0) -> list[float]:
    """Gaussian smoothing with the kernel cut at three sigma and renormalised at the ends."""
    reach = max(1, math.ceil(3 * sigma))
    kernel = [math.exp(-(d * d) / (2 * sigma * sigma)) for d in range(-reach, reach + 1)]
    out = []
    for i in range(len(values)):
        pairs = [(kernel[d + reach], values[i + d]) for d in range(-reach, reach + 1) if 0 <= i + d < len(values)]
        out.append(sum(k * v for k, v in pairs) / sum(k for k, _ in pairs))
    return out


def select(page: Blocks, sigma: float = 1.0) -> list[str]:
    """Texts of the blocks in the container that the content clusters point to."""
    blocks = without_noise(page)
    if not blocks:
        return []
    ratios = smooth([len(t) / max(1, tags) for t, tags, _, _ in blocks], sigma)
    mean = sum(ratios) / len(ratios)
    threshold = min(math.sqrt(sum((r - mean) ** 2 for r in ratios) / len(ratios)), max(ratios))
    mass = _sums(page.parents, [(e, len(t)) for (t, _, e, _), r in zip(blocks, ratios) if r >= threshold])
    named = [k for k, m in enumerate(mass) if page.kinds[k] in ("article", "main") and 2 * m > mass[0]]
    articles = [k for k in named if page.kinds[k] == "article"]
    pick = min(articles or named) if named else max(k for k, m in enumerate(mass) if 10 * m >= 9 * mass[0])
    inside = [False] * len(mass)
    for k in range(len(mass)):
        inside[k] = k == pick or k > 0 and inside[page.parents[k]]
    return [t for (t, _, e, links), r in zip(blocks, ratios) if inside[e] or not named and r >= threshold and 2 * links < len(t)]


def main_text(html: str | None, sigma: float = 1.0) -> str:
    """The article's blocks, joined by an empty line."""
    if not html:
        return ""
    parser = Blocks()
    for i in range(0, len(html), PIECE):
        parser.feed(html[i : i + PIECE])
    parser.close()
    parser._flush()
    return "\n\n".join(select(parser, sigma))


def extract(pages: DataFrame, sigma: float = 1.0) -> DataFrame:
    """(page_id, url, text, n_chars) for every page, one narrow pass."""
    key, url = (pages.schema[c].dataType.simpleString() for c in ("page_id", "url"))

    def run(batches):
        for b in batches:
            texts = [main_text(h.as_py(), sigma) for h in b.column("html")]
            yield pa.RecordBatch.from_arrays(
                [b.column("page_id"), b.column("url"), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], ["page_id", "url", "text", "n_chars"]
            )

    return pages.select("page_id", "url", "html").mapInArrow(run, f"page_id {key}, url {url}, text string, n_chars long")
