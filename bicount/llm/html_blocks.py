"""Main-text extraction by line-block distribution.

1. Markup is stripped to lines: a scanner reads tags, comments and character references;
   block-level elements end a line, inline ones do not. Scripts, styles and elements that
   HTML itself marks as something other than content (navigation, page headers and
   footers, asides, forms, notices, adverts, reader comments; by tag, role, or a word of
   the class or id) keep their place but their text does not count.
2. Every remaining line weighs its length in characters; menus, by the share of their text
   that links hold, weigh nothing. A line of what the page marks as its article or main
   part weighs ``SURGE`` more, and the border of such a part stands as ``WINDOW`` empty
   lines on the curve, so that neither side raises the other. Sums over ``WINDOW`` lines
   make the block curve.
3. A surge is a line that weighs something in a window over ``SURGE``; the dive comes where
   no window over ``SURGE`` holds further lines that do. Text between them is kept, from all
   such stretches in page order. Without any surge every line that weighs is kept.

Defined results: null or empty html gives an empty text; broken markup (unclosed or
stray tags, cut-off pages) is read leniently; repeated rows are extracted alike; extra
columns are ignored. Whole pages are read; nothing is capped.
"""

from __future__ import annotations

import html as entities
import itertools
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.llm.store import ship

WINDOW = 3
SURGE = 86
#: Share of a line's characters inside links from which it is a menu, not text.
LINKED = 0.6

#: Elements of the HTML standard.
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav noscript ol optgroup option p pre search section select summary table tbody td template tfoot th thead title tr ul video audio canvas iframe".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp".split())
NEVER = frozenset("head script style noscript template nav aside form footer select button textarea iframe object embed svg canvas audio video menu dialog title option fieldset label input map math".split())
#: Elements whose end tag may be missing, and what then ends them.
CLOSES = {"p": BLOCK - {"body", "html", "head"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "tbody", "tfoot"}, "td": {"td", "th", "tr"}, "th": {"td", "th", "tr"}, "option": {"option", "optgroup"}}

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z))*)(?:>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"([^\s\"'>/=]+)(?:\s*=\s*(\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z)|[^\s\"'>]+))?")
_SPACE = re.compile(r"\s+")
#: Words of class and id names that mark something other than the article.
_ASIDE = re.compile(
    r"(?:^|[\s_-])(?:ads?|adverts?|advertisements?|advertising|adbox|adslot|banner|sponsor(?:ed|s)?|promo(?:tion)?s?|nav(?:bar|igation)?|menus?|sidebars?|side-?bar|widgets?|breadcrumbs?|footer|site-?header|page-?header|masthead|topbar|cookies?|consent|gdpr|notices?|popup|modal|overlay|newsletter|subscribe|subscription|signup|sign-up|login|share|sharing|social|related|recommended|comments?|comment-?list|commentlist|respond|replies|disqus|discussion|pagination|pager|toolbar|toc)(?=$|[\s_-])", re.I)
#: Further ones, which an article may well use for its own parts.
_OUTSIDE = re.compile(r"(?:^|[\s_-])(?:copyright|legal|disclaimer|skip|search|form)(?=$|[\s_-])", re.I)
_ROLE = frozenset("navigation banner contentinfo complementary search form menu menubar dialog alert alertdialog note toolbar".split())
_MAIN_CLASS = re.compile(r"(?:^|[\s_-])(?:article(?:-?body|-?content|-?text)?|post-?(?:body|content|text)|entry-?content|main-?content|story-?body|content-?body)(?=$|\s)", re.I)


def _marks(tag: str, attributes: str, in_main: bool) -> tuple[bool, bool]:
    """(text doesn't count, is the page's main part)."""
    found: dict[str, str] = {}
    for m in _ATTRIBUTE.finditer(attributes):
        found.setdefault(m[1].lower(), (m[2] or "").strip("\"'"))
    names, role = f"{found.get('class', '')} {found.get('id', '')}", found.get("role", "").lower()
    main = tag in ("article", "main") or role in ("main", "article") or "articlebody" in found.get("itemprop", "").lower() or bool(_MAIN_CLASS.search(names))
    skip = tag in NEVER or role in _ROLE or "hidden" in found or found.get("aria-hidden") == "true" or "display:none" in found.get("style", "").replace(" ", "").lower()
    if tag == "header" and not in_main:
        skip = True
    if tag not in ("html", "body") and (_ASIDE.search(names) or not in_main and _OUTSIDE.search(names)) and not (main and tag in ("article", "main") and not re.search(r"comment", names, re.I)):
        skip = True
    return skip, main and not skip


def lines(page: str) -> list[tuple[str, float, bool]]:
    """(text, share of it in links, in a main part) of every counted line."""
    out: list[tuple[str, float, bool]] = []
    words: list[str] = []
    linked = 0
    stack: list[tuple[str, bool, bool]] = []  # tag, starts a part that doesn't count, starts a main part
    skipped = mains = links = 0

    def end_line() -> None:
        nonlocal linked
        if words:
            text = _SPACE.sub(" ", "".join(words)).strip()
            if text:
                out.append((text, min(1.0, linked / len(text)), mains > 0))
        words.clear()
        linked = 0

    def pop() -> None:
        nonlocal skipped, mains, links
        tag, s, m = stack.pop()
        if tag in BLOCK:
            end_line()
        skipped, mains, links = skipped - s, mains - m, links - (tag == "a")

    def text(raw: str) -> None:
        nonlocal linked
        if raw and not skipped:
            plain = entities.unescape(raw) if "&" in raw else raw
            words.append(plain)
            if links:
                linked += len(plain.strip())

    at = 0
    while True:
        m = _TOKEN.search(page, at)
        if not m:
            text(page[at:])
            break
        text(page[at : m.start()])
        at = m.end()
        tag = (m[2] or "").lower()
        if not tag:
            if m[0].startswith("<![CDATA["):
                text(m[0][9:].removesuffix("]]>").replace("&", "&amp;"))
            continue
        if m[1]:
            if tag in BLOCK:
                end_line()
            if any(t == tag for t, _, _ in stack):
                while stack:
                    closed = stack[-1][0]
                    pop()
                    if closed == tag:
                        break
            continue
        if tag == "br":
            if not skipped:
                words.append(" ")
            continue
        if tag in BLOCK:
            end_line()
        while stack and tag in CLOSES.get(stack[-1][0], ()):
            pop()
        if tag in BLOCK and any(t == "p" for t, _, _ in stack[-4:]):  # a paragraph with unclosed inline elements ends here too
            deep = len(stack) - 1 - [t for t, _, _ in reversed(stack)].index("p")
            if all(t not in BLOCK for t, _, _ in stack[deep + 1 :]):
                while len(stack) > deep:
                    pop()
        if tag in VOID or m[3].rstrip().endswith("/") and tag not in BLOCK and tag not in RAW:
            continue
        skip, main = _marks(tag, m[3], mains > 0)
        main = main and not skipped
        stack.append((tag, skip, main))
        skipped, mains, links = skipped + skip, mains + main, links + (tag == "a")
        if tag in RAW:
            close = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(page, at)
            if not skipped and tag == "textarea":
                text(page[at : close.start() if close else len(page)])
            at = close.end() if close else len(page)
            pop()
    end_line()
    return out


def curve(weights: list[int], window: int = WINDOW) -> list[int]:
    """Sum of the ``window`` lines that end at each line, and of those that end up to
    ``window`` - 1 lines after the last."""
    total = list(itertools.accumulate(weights, initial=0))
    n = len(weights)
    return [total[min(i + 1, n)] - total[max(i + 1 - window, 0)] for i in range(n + window - 1)]


def stretches(weights: list[int], window: int = WINDOW, surge: int = SURGE) -> list[tuple[int, int]]:
    """[start, end) of the lines between surge and dive points of the block curve."""
    n, block = len(weights), curve(weights, window)
    out, i = [], 0
    while i < n:
        if weights[i] and max(block[i : i + window]) > surge:
            j = i + 1
            # a line's own blocks are those of the windows that hold it
            while j < n and (weights[j] or max(block[j : j + window]) > surge and any(weights[j : j + window])):
                j += 1
            out.append((i, j))
            i = j
        else:
            i += 1
    return out


def extract(page: str | None) -> str:
    """Main text: its blocks joined by one line feed."""
    weights: list[int] = []
    place: list[int] = []  # of each line on the curve
    found, before = lines(page or ""), None
    for text, linked, main in found:
        if before is not None and main != before:
            weights += [0] * WINDOW
        before = main
        place.append(len(weights))
        weights.append(len(text) + SURGE if main else 0 if linked >= LINKED else len(text))
    kept = {k for i, j in stretches(weights) for k in range(i, j)} or set(place)
    return "\n".join(text for (text, _, _), k in zip(found, place, strict=True) if k in kept and weights[k])


def main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    ship(pages.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = [extract(h) for h in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html")).mapInArrow(run, "page_id long, url string, text string, n_chars long")
