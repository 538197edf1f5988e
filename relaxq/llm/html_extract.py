"""Main text of web pages from streaming parser events.

The page becomes lines, one for each block. A line's text-to-tag ratio, smoothed with a Gaussian over its neighbours, is
clustered against a threshold. Content lines decide: which menus are none, which containers are wrongly named like furniture, and, by
their votes, which container is the region. Names only strike (adverts, notices, forms, comments and the like); all else in the region is the text.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterable
from html.parser import HTMLParser
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relaxq.session import ship

from .common import table, text_kernel

# Element names and name parts.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
DROPPED = frozenset("script style aside footer form noscript template select button textarea iframe object svg math canvas audio video dialog title head".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr br img".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
LEAVES = HEADINGS | {"p", "li"}
KEPT_WHOLE = frozenset("html body article main".split())
FURNITURE = frozenset(
    "ad ads adbox adslot advert adverts advertisement advertising sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices alert popup modal overlay "
    "sidebar aside footer masthead form newsletter subscribe subscription signup login search share sharing social related recommended recommendations trending popular widget".split()
)
MENUS = frozenset("menu nav navbar navigation breadcrumb breadcrumbs topbar toolbar pagination pager skip".split())
COMMENTS = frozenset("comment comments commentlist reply replies respond disqus discussion".split())
ROLES = frozenset("banner contentinfo complementary search form alert dialog".split())
MENU_ROLES = frozenset("navigation menu menubar".split())
_HIDDEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden", re.I)
_PARTS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")
#: Names that tell what a page has or lacks, not what the element is.
_STATE = re.compile(r"(?:has|have|with|without|no|is|not|show|hide)(?:[-_]|(?=[A-Z]))")
#: Elements that the start of another one of the list ends.
_ENDS = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
SIGMA, THRESHOLD = 2.0, 0.5
#: Share of the content lines with which an article or main element is the region.
VOTES = 0.75
#: Share of the content that a container named like furniture must exceed to be the page's own text.
WRAPS = 0.5
#: How many times the content of another article the page's own has.
OUTWEIGHS = 2.0
FREE, NEVER, NAMED, MENU = range(4)


class Line(NamedTuple):
    """A block: its text, tags since the last one, characters in links, container, and heading level or 0."""

    text: str
    tags: int
    linked: int
    at: int
    heading: int


class _Lines(HTMLParser):
    """Collects blocks as lines with the container they stand in. All looking back is by position, so deep nesting costs its depth once."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.open: list[tuple[str, bool, int]] = []  # name, whether its text is dropped, container before
        self.places: defaultdict[str, list[int]] = defaultdict(list)  # positions in `open` by name
        self.shields: list[int] = []  # positions of containers, which implied ends don't cross
        self.dropped = self.links = 0
        self.parents, self.kinds, self.vetoes = [-1], [""], [FREE]
        self.container = 0
        self.parts: list[str] = []
        self.tags = self.linked = self.heading = 0
        self.lines: list[Line] = []

    def flush(self) -> None:
        text = " ".join("".join(self.parts).split())
        if text:
            self.lines.append(Line(text, max(1, self.tags), min(self.linked, len(text)), self.container, self.heading))
            self.tags = 0
        self.parts, self.linked, self.heading = [], 0, 0

    def veto(self, tag: str, attrs: dict[str, str | None]) -> int:
        """What the names say: text that is never content, furniture, or a menu that its lines may clear."""
        if tag in DROPPED or "hidden" in attrs or (attrs.get("aria-hidden") or "") == "true" or _HIDDEN.search(attrs.get("style") or ""):
            return NEVER
        within = bool(self.places["article"])
        if tag == "header" and not within:
            return NEVER
        named = {p.lower() for a in ("class", "id") for token in (attrs.get(a) or "").split() if not _STATE.match(token) for p in _PARTS.findall(token)}
        if tag in KEPT_WHOLE:
            return NEVER if tag == "article" and named & COMMENTS else FREE
        role = (attrs.get("role") or "").lower()
        if named & COMMENTS or role in ROLES:
            return NEVER
        if tag == "nav" or role in MENU_ROLES:
            return MENU
        if named & FURNITURE or ("header" in named and not within and not re.fullmatch("h[1-6]", tag)):
            return NAMED
        return MENU if named & MENUS else FREE

    def handle_starttag(self, tag: str, attrs: list) -> None:
        self.tags += 1
        if tag in VOID:
            if tag == "br":
                self.parts.append(" ")
            elif tag == "hr":
                self.flush()
            return
        for other in _ENDS.get(tag, ()):
            if self.places[other] and (not self.shields or self.places[other][-1] >= self.shields[-1]):
                self.close_to(other)
        block = tag not in INLINE
        if block:
            self.flush()
        attrs = dict(attrs)
        veto = self.veto(tag, attrs)
        drops = veto == NEVER or (veto != FREE and not block)
        self.places[tag].append(len(self.open))
        if block and tag not in ("p", "li"):
            self.shields.append(len(self.open))
        self.open.append((tag, drops, self.container))
        self.dropped += drops
        self.links += tag == "a"
        if block and (veto != FREE or tag not in LEAVES):
            self.parents.append(self.container)
            self.kinds.append("main" if tag == "main" or attrs.get("role") == "main" else tag)
            self.vetoes.append(veto)
            self.container = len(self.parents) - 1
        if tag in HEADINGS:
            self.heading = int(tag[1])

    def close_to(self, tag: str) -> None:
        """End open elements up to the last of this name."""
        while self.open:
            name, drops, before = self.open.pop()
            if name not in INLINE:
                self.flush()
            self.places[name].pop()
            if self.shields and self.shields[-1] == len(self.open):
                self.shields.pop()
            self.dropped -= drops
            self.links -= name == "a"
            self.container = before
            if name == tag:
                return

    def handle_endtag(self, tag: str) -> None:
        self.tags += 1
        if tag not in INLINE:
            self.flush()
        if self.places[tag] and tag not in VOID:
            self.close_to(tag)

    def handle_data(self, data: str) -> None:
        if not self.dropped:
            self.parts.append(data)
            if self.links:
                self.linked += len(data)


def smoothed_ratios(ratios: np.ndarray, sigma: float = SIGMA) -> np.ndarray:
    """Gaussian smoothing with weights renormalised at the ends."""
    reach = int(3 * sigma)
    kernel = np.exp(-0.5 * (np.arange(-reach, reach + 1) / sigma) ** 2)
    full = np.convolve(ratios, kernel)[reach : reach + len(ratios)]
    return full / np.convolve(np.ones(len(ratios)), kernel)[reach : reach + len(ratios)]


def content_lines(ratios: np.ndarray, threshold: float = THRESHOLD) -> np.ndarray:
    """Lines whose smoothed ratio, and whose own, reach the share `threshold` of the spread of the ratios.

    Where no line does, those with any text outside links; where there are none either, all.
    """
    smooth = smoothed_ratios(ratios)
    least = threshold * ratios.std()
    chosen = (smooth >= least) & (ratios >= least) & (ratios > 0)
    return chosen if chosen.any() else ratios > 0 if (ratios > 0).any() else np.ones(len(ratios), dtype=bool)


class _Tree:
    """Containers of a page, numbered so that children come after their parents."""

    def __init__(self, parents: list[int]) -> None:
        self.parents = parents
        self.size = len(parents)

    def totals(self, values: Iterable[tuple[int, float]]) -> list[float]:
        """Sums over subtrees of amounts given by container."""
        out = [0.0] * self.size
        for at, x in values:
            out[at] += x
        for at in range(self.size - 1, 0, -1):
            out[self.parents[at]] += out[at]
        return out

    def inside(self, roots: Iterable[int]) -> list[bool]:
        out = [False] * self.size
        for r in roots:
            out[r] = True
        for at in range(1, self.size):
            out[at] = out[at] or out[self.parents[at]]
        return out


def _vetoed(tree: _Tree, page: _Lines, chosen: list[bool]) -> list[bool]:
    """Per line, whether names strike it. They are overruled by the clusters: a menu's line that is content beside other content stays,
    and so does a container named like furniture that holds most of the content and the page's first heading."""
    lines = page.lines
    content = tree.totals((x.at, len(x.text)) for x, yes in zip(lines, chosen, strict=True) if yes)
    head = min((x.heading for x in lines if x.heading), default=0)
    first = next((x.at for x in lines if x.heading and x.heading == head), None)
    heads = tree.totals([] if first is None else [(first, 1)])
    named = [c for c, v in enumerate(page.vetoes) if v == NAMED]
    sure = tree.inside(c for c in named if first is not None and not heads[c])
    base = sum(len(x.text) for x, yes in zip(lines, chosen, strict=True) if yes and not sure[x.at])
    struck = tree.inside(c for c in named if sure[c] or content[c] <= WRAPS * base)
    menus = tree.inside(c for c, v in enumerate(page.vetoes) if v == MENU)
    beside = any(yes and not menus[x.at] for x, yes in zip(lines, chosen, strict=True))
    return [struck[x.at] or (menus[x.at] and not (yes and beside)) for x, yes in zip(lines, chosen, strict=True)]


def _common(tree: _Tree, places: set[int]) -> int:
    """The innermost container that holds all of these."""
    count = tree.totals((p, 1) for p in places)
    return max(c for c in range(tree.size) if count[c] == len(places))


def main_text(html: str) -> str:
    """The article's blocks joined by empty lines; an empty string if there is none. Nothing inside is dropped or capped."""
    page = _Lines()
    page.feed(html)
    page.close()
    page.flush()
    lines = page.lines
    if not lines:
        return ""
    tree = _Tree(page.parents)
    chosen = [bool(x) for x in content_lines(np.array([0.0 if 2 * x.linked > len(x.text) else len(x.text) / x.tags for x in lines]))]
    vetoed = _vetoed(tree, page, chosen)
    # An article that outweighs those beside it makes them cards of other articles.
    content = tree.totals((x.at, len(x.text)) for x, yes, no in zip(lines, chosen, vetoed, strict=True) if yes and not no)
    nested = tree.inside(c for c in range(tree.size) if page.kinds[c] == "article")
    outer = [c for c in range(1, tree.size) if page.kinds[c] == "article" and not nested[page.parents[c]]]
    best = max(outer, key=lambda c: (content[c], -c), default=0)
    cards = tree.inside(c for c in outer if c != best and content[best] >= OUTWEIGHS * content[c])
    vetoed = [no or cards[x.at] for x, no in zip(lines, vetoed, strict=True)]
    left = [i for i in range(len(lines)) if not vetoed[i]]
    core = [i for i in left if chosen[i]] or left
    if not core:
        return ""
    # Content lines vote: the innermost article or main element with most of them is the region, else what holds them all.
    votes = tree.totals((lines[i].at, 1) for i in core)
    semantic = [c for c in range(1, tree.size) if page.kinds[c] in ("article", "main") and votes[c] >= VOTES * len(core)]
    if semantic:
        region = max(semantic, key=lambda c: (page.kinds[c] == "article", c if page.kinds[c] == "main" else -c))
    else:
        region = _common(tree, {lines[i].at for i in core})
    links = tree.totals((lines[i].at, 2 * lines[i].linked > len(lines[i].text)) for i in left)
    heads = tree.totals((lines[i].at, 1) for i in left if 0 < lines[i].heading <= 2)
    while region > 0 and page.kinds[page.parents[region]] not in ("", "html", "body") and heads[page.parents[region]] > heads[region] and links[page.parents[region]] == links[region]:
        region = page.parents[region]  # a heading beside the text is the article's own
    inside = tree.inside([region])
    if page.kinds[region] in ("", "html", "body"):
        # The page itself: before the first and after the last content line, containers without content aren't the article's.
        edges = tree.inside(c for c in range(1, tree.size) if page.parents[c] == region and not votes[c] and not heads[c])
        left = [i for i in left if core[0] <= i <= core[-1] or not edges[lines[i].at]]
    return "\n\n".join(lines[i].text for i in left if inside[lines[i].at])


def extract(pages: DataFrame, id_col: str = "page_id", html_col: str = "html") -> DataFrame:
    """(page_id, text): the main text of each whole page, in one pass without a shuffle.

    Null and empty pages and pages without text give an empty text; broken markup is read as far as the parser
    goes; repeated rows stay; an empty table gives no rows; other columns are ignored.
    """
    return text_kernel(pages, id_col, html_col, lambda texts: [{"text": main_text(t)} for t in texts], "text string", ["text"])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The url rides along: the page's id and url travel together as one key through the kernel."""
    pages = table(spark, sf_dir, "pages")
    out = extract_with(pages, "url")
    return out.select("page_id", "url", "text", F.char_length("text").cast("bigint").alias("n_chars"))


def extract_with(pages: DataFrame, *carry: str) -> DataFrame:
    """As `extract`, nulls, repeats, empty tables, very long and broken pages included, with string columns of the page carried
    through the kernel, so no join back is needed. Other columns are ignored; a carried one must not be called page_id or text."""
    ship(pages.sparkSession)
    schema = pa.schema([("page_id", pa.int64()), *((c, pa.string()) for c in carry), ("text", pa.string())])

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part = batch.slice(at, 64)
                texts = [main_text(t or "") for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), *(part.column(2 + i) for i in range(len(carry))), pa.array(texts, pa.string())], schema=schema)

    ddl = ", ".join(["page_id bigint", *(f"{c} string" for c in carry), "text string"])
    return pages.select(F.col("page_id").cast("bigint"), F.col("html").cast("string"), *(F.col(c).cast("string") for c in carry)).mapInArrow(run, ddl)
