"""Main-text extraction from HTML by text-to-tag ratio (operator 9).

The standard library's parser is fed the page in pieces and its events build one line per block:
a block is what lies between two block-level tags. Each line has a text-to-tag ratio, its
characters over the tags met in it (one at least). The ratios are smoothed with a Gaussian and
clustered at a threshold, the standard deviation of the smoothed ratios; lines above it are seeds
of content; a page without one has no main text. The content region is what the seeds select: the
sectioning elements (``article``, ``main``) that hold a seed where these hold most of the seeds' text, else the
deepest element that encloses every seed; and every line in it is kept, however short, except lines inside boilerplate elements: menus, headers, footers, sidebars,
forms, scripts, styles, templates, and elements whose class, identifier or role names adverts,
notices, comments or navigation.

Character references are decoded, white space inside a block becomes one space, blocks are
trimmed, empty ones dropped and the rest joined in page order by one line feed. Null or empty html
gives the empty text; a page without block markup is one block; unclosed elements end where their
container ends; repeated rows each give a row. Memory per page is linear in the page.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html.parser import HTMLParser

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

# Element classes of HTML.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre section select summary table tbody td tfoot th thead title tr ul".split()
)
NEVER = frozenset("script style noscript template head title nav footer aside form button select textarea option iframe object svg canvas dialog menu".split())
CLOSES_P = BLOCK - frozenset("body head html li dd dt td th tr tbody thead tfoot caption option optgroup legend title summary".split())
SAME_KIND = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
BOILERPLATE = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|adsense|banner|sponsor\w*|promo\w*|comments?|commentlist|disqus|respond|replies|reply|cookies?|consent|gdpr|notice|alert|popup|modal|newsletter|subscribe|"
    r"signup|login|sidebar|side-bar|widget\w*|nav\w*|menu\w*|breadcrumbs?|pagination|pager|footer|foot|masthead|topbar|toolbar|header|share|sharing|social|related|recommend\w*|skip|search)(?=$|[\s_-])",
    re.I,
)
ROLES = frozenset("navigation banner contentinfo complementary search form alert alertdialog dialog menu menubar toolbar".split())


class Lines(HTMLParser):
    """Parser events to lines: (text, tags, path of open elements, in boilerplate)."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.open: list[tuple[str, int, bool]] = []  # name, number, boilerplate at or above
        self.number = 0
        self.lines: list[tuple[str, int, tuple[int, ...], bool]] = []
        self.parts: list[str] = []
        self.dropped: list[str] = []  # text of boilerplate elements within or around the block
        self.tags = 0
        self.sections: dict[int, str] = {}

    def flush(self) -> None:
        path = tuple(n for _, n, _ in self.open)
        for parts, bad in ((self.parts, False), (self.dropped, True)):
            if text := " ".join("".join(parts).split()):
                self.lines.append((text, self.tags, path, bad))
        self.parts, self.dropped, self.tags = [], [], 0

    def pop(self, upto: int) -> None:
        del self.open[upto:]

    def handle_starttag(self, tag: str, attrs) -> None:
        if tag in BLOCK:
            self.flush()
        if tag in CLOSES_P:
            for k in range(len(self.open) - 1, -1, -1):
                name = self.open[k][0]
                if name == "p":
                    self.pop(k)
                    break
                if name in BLOCK:
                    break
        if tag in SAME_KIND:
            for k in range(len(self.open) - 1, -1, -1):
                name = self.open[k][0]
                if name in SAME_KIND[tag]:
                    self.pop(k)
                    break
                if name in ("ul", "ol", "dl", "table", "select", "menu", "div", "article", "section", "body"):
                    break
        self.tags += 1
        if tag == "br":
            self.parts.append(" ")
        if tag in VOID:
            return
        self.number += 1
        above = bool(self.open) and self.open[-1][2]
        inside = any(n in ("article", "main") for n, _, _ in self.open)
        self.open.append((tag, self.number, above or self.boilerplate(tag, dict(attrs), inside)))
        if tag in ("article", "main"):
            self.sections[self.number] = tag

    @staticmethod
    def boilerplate(tag: str, attrs: dict, inside: bool) -> bool:
        if tag in NEVER or (tag == "header" and not inside) or attrs.get("hidden", "no") != "no" or (attrs.get("role") or "").lower() in ROLES:
            return True
        if tag in ("html", "body", "article", "main") or tag in ("b", "i", "em", "strong", "h1"):
            return False
        return any(BOILERPLATE.search(attrs.get(a) or "") for a in ("class", "id"))

    def handle_startendtag(self, tag: str, attrs) -> None:
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.handle_endtag(tag)

    def handle_endtag(self, tag: str) -> None:
        if tag in BLOCK:
            self.flush()
        self.tags += 1
        for k in range(len(self.open) - 1, -1, -1):
            if self.open[k][0] == tag:
                self.pop(k)
                return
            if self.open[k][0] in ("article", "main", "body", "table") and tag not in BLOCK:
                return

    def handle_data(self, data: str) -> None:
        (self.dropped if self.open and self.open[-1][2] else self.parts).append(data)


def smoothed(ratios: list[float], sigma: float = 1.0) -> list[float]:
    """Gaussian smoothing over lines, the kernel cut at three sigma and renewed at the ends."""
    import math

    reach = max(1, int(3 * sigma))
    kernel = [math.exp(-(k * k) / (2 * sigma * sigma)) for k in range(-reach, reach + 1)]
    out = []
    for i in range(len(ratios)):
        total = weight = 0.0
        for k, w in enumerate(kernel, i - reach):
            if 0 <= k < len(ratios):
                total += w * ratios[k]
                weight += w
        out.append(total / weight)
    return out


def main_text(html: str | None, piece: int = 1 << 16) -> str:
    """The page's main text; the parser is fed ``piece`` characters at a time."""
    if not html:
        return ""
    parser = Lines()
    for at in range(0, len(html), piece):
        parser.feed(html[at : at + piece])
    parser.close()
    parser.flush()
    lines = parser.lines
    usable = [i for i, x in enumerate(lines) if not x[3]]
    if not usable:
        return ""
    smooth = smoothed([0.0 if bad else len(text) / max(1, tags) for text, tags, _, bad in lines])
    mean = sum(smooth) / len(smooth)
    threshold = (sum((x - mean) ** 2 for x in smooth) / len(smooth)) ** 0.5
    seeds = [i for i in usable if smooth[i] >= threshold and smooth[i] > 0]
    if not seeds:
        return ""
    # the articles and mains with a seed, if they hold most of the seeds' text; else the deepest element that encloses every seed
    marked = frozenset(parser.sections).intersection(*[{n for i in seeds for n in lines[i][2]}])
    held = sum(len(lines[i][0]) for i in seeds if not marked.isdisjoint(lines[i][2]))
    if 2 * held > sum(len(lines[i][0]) for i in seeds):
        keep = marked
    else:
        shared = set(lines[seeds[0]][2]).intersection(*[lines[i][2] for i in seeds])
        if len(seeds) == 1:  # not the one block alone: what holds it
            shared.discard(max(shared, default=None))
        keep = frozenset([max(shared)]) if shared else None
    return "\n".join(lines[i][0] for i in usable if keep is None or not keep.isdisjoint(lines[i][2]))


def extracted(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars) of every page."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            for at in range(0, b.num_rows, 500):
                part = b.slice(at, 500)
                texts = [main_text(t.as_py()) for t in part.column(2)]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html")).mapInArrow(run, "page_id long, url string, text string, n_chars long")


def op9_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extracted(table(spark, sf_dir, "pages"))


QUERIES = {"op9_html_extract": op9_html_extract}
SQL = {"op9_html_extract": None}
