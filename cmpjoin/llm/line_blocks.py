"""Main text of HTML pages by the distribution of line blocks.

Markup is stripped into lines, one for each block element and for text that follows one. A line weighs what text it has outside links; lines of a menu, header, footer, sidebar, notice, advert, form or comment section keep their
place but weigh nothing, like markup alone. Weights are summed over a sliding window of lines. Between two dives, where a whole window weighs nothing, lies a stretch; it is
main text if a window in it surges to a level. All lines of such a stretch are kept, from the first that weighs something to the last, however short and whether links or not, and a page
may have several. If no window of a page reaches the level, the page's heaviest is the level.

Where a page marks its article, the mark is a prior: lines inside weigh PRIOR times their text and lines outside so much less than theirs, and the article's ends are dives. So short text inside surges and
only long text outside does. An element is never set aside if it holds the article.

Defined cases: null or empty html, and a page without main text, give the empty text; broken or unclosed markup is read as far as it goes;
white space of any kind inside a block becomes one space; lines without text outside links give the empty text where a page has nothing else; texts of any length are read whole; ties of windows all surge; repeated rows give
equal results; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import html
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WINDOW = 3
#: Weight of a window that is a surge: characters, on pages that mark no article.
SURGE = 80
#: How much more a character weighs inside a marked article, and less outside it.
PRIOR = 8
#: Elements without text of their own, elements that break lines, and elements and names that are not main text.
OPAQUE = "script style noscript template iframe object svg math canvas select textarea button title head"
BLOCKS = "address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul"
ASIDE = "nav header footer aside form menu dialog"
NAMES = "ad ads advert adverts advertisement banner breadcrumb breadcrumbs comment comments cookie cookies consent disqus footer header login masthead menu menubar modal nav navbar navigation newsletter notice notices notification overlay pagination popup promo promoted recommended related replies respond reply rss share sharing sidebar signup skip social sponsor sponsored subscribe toolbar widget"
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())

_block, _aside, _names, _opaque = (frozenset(x.split()) for x in (BLOCKS, ASIDE, NAMES, OPAQUE))
_hidden = re.compile(r"(?is)<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?\]\]>|<[!?][^>]*>|<(" + "|".join(OPAQUE.replace(" head", "").split()) + r")\b(?:\"[^\"]*\"|'[^']*'|[^>\"'])*>.*?(?:</\1\s*>|\Z)")
_tag = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*)>")
_mark = re.compile(r"(?i)\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))")
_word = re.compile(r"[a-z]+")


class _Line:
    __slots__ = ("aside", "inside", "linked", "opened", "parts")

    def __init__(self, inside: bool, aside: bool, opened: bool):
        self.parts, self.linked, self.inside, self.aside, self.opened = [], [], inside, aside, opened


def _is_aside(name: str, attributes: str, in_article: bool) -> bool:
    if name in _aside and not (name == "header" and in_article):
        return True
    if name in ("body", "html", "article", "main") or not attributes:
        return False
    for m in _mark.finditer(attributes):
        for word in (m[1] or m[2] or m[3] or "").lower().split():
            tokens = re.split(r"_+|-(?=\w)", word)
            # a name like with-sidebar is that of the element beside it
            if tokens[0] not in ("with", "has", "no", "without") and any(t in _names or t in ("complementary", "contentinfo", "search") for t in tokens):
                return True
    return False


def _ends(tags: list[re.Match]) -> dict[int, int]:
    """Number of the tag that closes each opening one. A paragraph ends with the next block; other elements without a closing tag are left out."""
    found: dict[int, int] = {}
    stacks: dict[str, list[int]] = {}
    paragraph = None
    for k, t in enumerate(tags):
        name = t[2].lower()
        if paragraph is not None and name in _block:
            found[paragraph], paragraph = k, None
        if name == "p":
            paragraph = None if t[1] else k
        elif t[1]:
            if stacks.get(name):
                found[stacks[name].pop()] = k
        elif name not in VOID:
            stacks.setdefault(name, []).append(k)
    if paragraph is not None:
        found[paragraph] = len(tags)
    return found


def page_lines(page: str) -> tuple[list[str], list[float]]:
    """Text of each line ('' where it is none) and its weight; at the ends of an article stands a line with weight -1."""
    page = _hidden.sub(" ", page)
    tags = list(_tag.finditer(page))
    ends = _ends(tags)
    articles = [k for k, t in enumerate(tags) if not t[1] and t[2].lower() in ("article", "main")]
    lines = [_Line(False, False, False)]
    inside, skip_to, in_link, at = 0, -1, False, 0

    def text(raw: str) -> None:
        if raw and not lines[-1].aside:
            lines[-1].parts.append(raw)
            if in_link:
                lines[-1].linked.append(raw)

    for k, t in enumerate(tags):
        text(page[at : t.start()])
        at = t.end()
        closing, name = bool(t[1]), t[2].lower()
        if k >= skip_to and not closing and name not in VOID and not t[3].endswith("/") and _is_aside(name, t[3], inside > 0):
            end = ends.get(k, -1)
            if end > k and not any(k < a < end for a in articles):
                skip_to = end
        aside = k < skip_to
        if name == "a":
            in_link = not closing
        if name in ("article", "main") and not aside and (not closing or inside):
            inside += -1 if closing else 1
            lines += [None, _Line(inside > 0, False, False)]
        elif name == "br" and lines[-1].aside == aside:
            lines[-1].parts.append(" ")
        elif name == "br" or name in _block or lines[-1].aside != aside:
            lines.append(_Line(inside > 0, aside, not closing))
    text(page[at:])
    texts, weights = [], []
    for x in lines:
        if x is None:
            texts.append("")
            weights.append(-1.0)
            continue
        line = " ".join(html.unescape("".join(x.parts)).split())
        if not line and not x.opened:
            continue
        texts.append(line)
        own = max(0, len(line) - len(" ".join(html.unescape("".join(x.linked)).split())))
        weights.append(float(own) if not articles else own * PRIOR if x.inside else own / PRIOR)
    return texts, weights


def stretches(weights: list[float], window: int = WINDOW, surge: float = SURGE) -> list[tuple[int, int]]:
    """(first, last) line of each stretch that surges; a negative weight is a dive by itself."""
    found, now, since = [], None, 0  # now: [first, last, peak]
    for i, w in enumerate([*weights, -1.0]):
        if w > 0:
            if now is None:
                now = [i, i, 0.0]
            now[1], since = i, 0
            at = max(now[0], i - window + 1)
            now[2] = max(now[2], sum(x for x in weights[at : i + 1]))
        elif now is not None:
            since += 1
            if w < 0 or since >= window:
                found.append(tuple(now))
                now, since = None, 0
    level = min(surge, max((p for _, _, p in found), default=0.0))
    return [(a, b) for a, b, p in found if p >= level]


def main_text(page: str | None, window: int = WINDOW, surge: float = SURGE) -> str:
    if not page:
        return ""
    texts, weights = page_lines(page)
    return " ".join(t for a, b in stretches(weights, window, surge) for t in texts[a : b + 1] if t)


def extract(pages: DataFrame, window: int = WINDOW, surge: float = SURGE, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Per page: page_id, url, text, n_chars. One pass, no shuffle."""
    ident, kind = pages.schema[id_col].dataType.simpleString(), pages.schema[url_col].dataType.simpleString()

    def run(batches):
        for batch in batches:
            texts = [main_text(h.as_py(), window, surge) for h in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).cast("string").alias("html")).mapInArrow(run, f"page_id {ident}, url {kind}, text string, n_chars bigint")
