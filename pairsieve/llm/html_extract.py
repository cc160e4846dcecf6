"""Main text of web pages by text-to-tag ratio.

The standard-library parser feeds events to a line builder: block elements end a line, inline ones do not.
Each line has the ratio of its text to its tags (link text counts for nothing), on a logarithmic scale, so that one
huge line does not set the spread; ratios are smoothed by a Gaussian, and a threshold at half the spread of the page parts lines of content from the rest. The region of the page (an
element that holds lines) with the greatest sum of smoothed ratios over the threshold is the content, and all its lines are
taken. Where the whole page is the best region, runs of chosen lines take short gaps between them. An element marked as an
article wins only among regions that come near the best one. Lines in menus, headers, footers, asides, forms, adverts,
notices, scripts, styles and comments are never content.

Null and empty html gives the empty string. Very long pages are parsed whole, in time linear in their length. Repeated rows
are extracted each time; of regions with equal sums (ties) the marked one is taken, else the innermost. Extra columns pass
through ``extract``; columns named text and n_chars are replaced. Empty tables give empty results.
"""

from __future__ import annotations

import math
import re
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pairsieve.runtime import bound_arrow

# Element names and the words of class, id and role that mark what is not content.
_BLOCK = frozenset(
    "address article aside blockquote body br caption center dd details dialog dir div dl dt fieldset figcaption figure "
    "footer form h1 h2 h3 h4 h5 h6 header hr html li main menu nav ol option p pre section select summary table tbody "
    "td tfoot th thead title tr ul".split()
)
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_NEVER = frozenset(
    "script style noscript template head nav footer aside form button select textarea iframe svg object menu dialog "
    "audio video canvas map math".split()
)
_MARKED = re.compile(
    r"(?:^|[\s_-])(?:ad|ads|advert|adverts|advertisement|banner|sponsor|sponsored|promo|cookie|cookies|consent|notice|"
    r"popup|modal|nav|navbar|navigation|menu|breadcrumb|breadcrumbs|sidebar|side|aside|footer|header|masthead|comment|"
    r"comments|disqus|reply|replies|share|sharing|social|related|newsletter|subscribe|login|search|pagination|pager|"
    r"complementary|contentinfo)(?:$|[\s_-])",
    re.I,
)
_ARTICLE = frozenset(("article", "main"))
_REGION = frozenset("body article main section div center table td blockquote".split())

#: Width of the Gaussian in lines, and the share of the standard deviation that sets the threshold.
SIGMA, SHARE = 1.0, 0.5
#: A marked region wins from this share of the best sum on.
NEAR = 0.5
#: Longest gap between chosen lines that is taken with them.
GAP = 2


class LineBuilder(HTMLParser):
    """Lines [text, link text length, tags, barred, region] and regions [parent, marked] from parser events."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.lines, self.parts, self.tags, self.links = [], [], 0, 0
        self.open: list[tuple[str, bool, bool, bool, int]] = []  # name, bars, article, link, region outside
        self.barred = self.article = self.linked = self.region = 0
        self.regions: list[tuple[int, bool]] = [(0, False)]  # the page itself

    def end_line(self) -> None:
        text = " ".join("".join(self.parts).split())
        if text:
            self.lines.append((text, min(self.links, len(text)), self.tags, self.barred > 0, self.region))
            self.tags = 0
        self.parts, self.links = [], 0

    def handle_starttag(self, tag, attrs):
        if tag in _BLOCK or tag in _NEVER:
            self.end_line()
        self.tags += 1
        if tag == "body":
            self.handle_endtag("head")  # a head may be left open
        if tag in _VOID:
            return
        bars = tag in _NEVER or (tag == "header" and not self.article)
        if not bars and tag not in ("html", "body", "article", "main"):
            bars = any(k in ("class", "id", "role") and v and _MARKED.search(v) is not None for k, v in attrs)
        if not bars:
            bars = any(k == "hidden" or (k == "aria-hidden" and v == "true") for k, v in attrs)
        article, link = tag in _ARTICLE, tag == "a"
        self.open.append((tag, bars, article, link, self.region))
        if tag in _REGION and tag != "body":
            self.regions.append((self.region, article))
            self.region = len(self.regions) - 1
        self.barred += bars
        self.article += article
        self.linked += link

    def handle_startendtag(self, tag, attrs):
        if tag in _BLOCK:
            self.end_line()
        self.tags += 1

    def handle_endtag(self, tag):
        if tag in _BLOCK or tag in _NEVER:
            self.end_line()
        self.tags += 1
        for k in range(len(self.open) - 1, -1, -1):
            if self.open[k][0] == tag:
                self.region = self.open[k][4]
                for _, bars, article, link, _ in self.open[k:]:
                    self.barred -= bars
                    self.article -= article
                    self.linked -= link
                del self.open[k:]
                break
            # An inline end tag does not reach out of the block that holds it.
            if self.open[k][0] in ("article", "main", "body", "table", "td") and tag not in _BLOCK | _NEVER:
                break

    def handle_data(self, data):
        self.parts.append(data)
        if self.linked:
            self.links += len(data)


def smoothed(ratios: list[float], sigma: float = SIGMA) -> list[float]:
    """Gaussian smoothing; near the ends the weights inside the page are scaled to one."""
    reach = max(1, math.ceil(3 * sigma))
    weights = [math.exp(-(k * k) / (2 * sigma * sigma)) for k in range(-reach, reach + 1)]
    out = []
    for i in range(len(ratios)):
        total = mass = 0.0
        for k in range(max(0, i - reach), min(len(ratios), i + reach + 1)):
            w = weights[k - i + reach]
            total += w * ratios[k]
            mass += w
        out.append(total / mass)
    return out


def best_region(regions: list[tuple[int, bool]], gains: list[tuple[int, float]]) -> int:
    """The region with the greatest sum of gains, inner regions included; of near ones a marked one, of equal ones the innermost."""
    sums = [0.0] * len(regions)
    for region, gain in gains:
        sums[region] += gain
    for k in range(len(regions) - 1, 0, -1):  # inner regions come after outer ones
        sums[regions[k][0]] += sums[k]
    most = max(sums)
    marked = [k for k in range(len(regions)) if regions[k][1] and sums[k] > 0 and sums[k] >= NEAR * most]
    if marked:
        return max(marked, key=lambda k: (sums[k], -k))
    return max(k for k in range(len(regions)) if sums[k] >= most - 1e-9 * abs(most))


def content_lines(lines: list[tuple], regions: list[tuple[int, bool]]) -> list[int]:
    """Positions of the content among the lines of a page."""
    free = [i for i, line in enumerate(lines) if not line[3]]
    if not free:
        return []
    ratios = [math.log1p((len(lines[i][0]) - lines[i][1]) / max(1, lines[i][2])) for i in free]
    even = smoothed(ratios)
    mean = sum(even) / len(even)
    spread = math.sqrt(sum((x - mean) ** 2 for x in even) / len(even))
    threshold = min(SHARE * spread, max(even))
    chosen = [x >= threshold and ratios[k] > 0 for k, x in enumerate(even)]
    if not any(chosen):
        return []
    best = best_region(regions, [(lines[i][4], x - threshold) for i, x in zip(free, even)])
    if best:
        inside = [False] * len(regions)
        for k in range(best, len(regions)):
            inside[k] = k == best or inside[regions[k][0]]
        return [i for i in free if inside[lines[i][4]]]
    picked = [k for k, c in enumerate(chosen) if c]
    for a, b in zip(picked, picked[1:]):
        if 1 < b - a <= GAP + 1:
            for k in range(a + 1, b):
                chosen[k] = True
    return [i for i, c in zip(free, chosen) if c]


def main_text(html: str | None) -> str:
    if not html:
        return ""
    builder = LineBuilder()
    builder.feed(html)
    builder.close()
    builder.end_line()
    return " ".join(builder.lines[i][0] for i in content_lines(builder.lines, builder.regions))


def extract(pages: DataFrame, html: str = "html", keep: list[str] | None = None) -> DataFrame:
    """The columns ``keep`` (all but the html by default) with text and n_chars of every row."""
    bound_arrow(pages.sparkSession)
    keep = keep or [c for c in pages.columns if c not in (html, "text", "n_chars")]
    ready = pages.select(*[F.col(f"`{c}`") for c in keep], F.col(html).alias("__html"))
    fields = [T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())]
    schema = T.StructType([*ready.schema.fields[:-1], *fields])

    def run(batches):
        for batch in batches:
            texts = [main_text(h) for h in batch.column("__html").to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:-1], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())],
                [*batch.schema.names[:-1], "text", "n_chars"],
            )

    return ready.mapInArrow(run, schema)
