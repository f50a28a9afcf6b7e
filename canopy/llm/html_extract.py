"""Main text of web pages by line-block distribution.

Markup is stripped to lines, one per block element in page order.  A line weighs its text outside links; lines inside menus, forms,
adverts, notices, comments and the like weigh nothing, and where a page marks an article, just the lines inside it
weigh, with all their text.  The sum of weights over a sliding window of lines is the block distribution: it surges where running text begins
and dives where it ends; the border of an element that holds blocks together (``AROUND``) is a stretch of empty lines.  Lines between a surge and its dive are kept,
if the distribution rises high enough there, and so are lines of the same
content block (the element around them) before or after, however far an advert or a list of links is between them.  Where a page marks its article, any rise is enough.

Cases: null or empty html gives an empty text; tags left open end with their parent or the page; a page of plain text is one line;
repeated rows each give a row; an empty table gives no rows; other columns are ignored; pages are read whole.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from canopy.llm.common import slices

WINDOW = 3
#: A window sum that is running text anyhow, and the share of the page's highest sum that is enough on sparse pages.
SURGE = 150
SURGE_SHARE = 0.3

# Element names and the words in class, id and role that mark what isn't the article.
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr"
    " html li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style title textarea xmp".split())
OUT = frozenset("nav footer aside form menu dialog noscript template iframe object button select svg head canvas audio video".split())
MARKS = frozenset(
    "ad ads adv advert adverts advertisement banner sponsor sponsored promo cookie cookies consent gdpr notice alert popup modal overlay sidebar aside menu nav navbar"
    " navigation breadcrumb breadcrumbs pagination pager comment comments disqus respond reply replies share sharing social related recommended newsletter"
    " subscribe signup login search footer masthead topbar toolbar widget widgets copyright tags".split()
)
READER = frozenset("comment comments disqus respond reply replies".split())
PARAGRAPH_ENDS = BLOCK - {"option"}
#: Elements that hold the blocks of one text together.
AROUND = frozenset("article body center div html main section td".split())

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[(?P<cdata>.*?)\]\]>|<[!?][^>]*>|<(?P<end>/?)(?P<name>[A-Za-z][A-Za-z0-9:_-]*)(?P<attrs>(?:[^<>\"']|\"[^\"]*\"|'[^']*')*)/?>",
    re.S,
)
_HINT = re.compile(r"""(?:^|\s)(?:class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
_SPLIT = re.compile(r"[^A-Za-z]+|(?<=[a-z])(?=[A-Z])")
_HIDDEN = re.compile(r"""(?:^|\s)hidden(?:\s|=|$)|aria-hidden\s*=\s*["']?true|display\s*:\s*none""", re.I)


def _hints(attrs: str) -> frozenset[str]:
    return frozenset(w.lower() for m in _HINT.finditer(attrs) for w in _SPLIT.split(m[1]) if w)


def lines(page: str) -> list[tuple[str, int, bool, bool, int]]:
    """(text, weight, in an article, dropped, number of the element around it) of each block of a page, in page order."""
    out: list[tuple[str, int, bool, bool, int]] = []
    parts: list[str] = []
    linked = 0
    # open elements: name, whether text inside is out, whether inside an article, whether inside a link, number
    stack: list[tuple[str, bool, bool, bool, int]] = [("", False, False, False, 0)]
    opened = 0

    def around() -> int:
        """The number of the element around the innermost block."""
        k = len(stack) - 1
        while k > 0 and stack[k][0] not in BLOCK:
            k -= 1
        return next((x[4] for x in stack[max(k - 1, 0) :: -1] if x[0] in AROUND), 0)

    def close() -> None:
        nonlocal linked
        text = " ".join(html.unescape("".join(parts)).split())
        if text:
            _, dropped, article, _, _ = stack[-1]
            out.append((text, 0 if dropped else max(0, len(text) - linked), article and not dropped, dropped, around()))
        parts.clear()
        linked = 0

    def say(text: str) -> None:
        nonlocal linked
        if text:
            parts.append(text)
            if stack[-1][3]:
                linked += len(" ".join(text.split()))

    at = 0
    while m := _TOKEN.search(page, at):
        say(page[at : m.start()])
        at = m.end()
        if m["cdata"] is not None:
            say(m["cdata"])
        if m["name"] is None:
            continue
        name, attrs = m["name"].lower(), m["attrs"] or ""
        if m["end"]:
            if name in BLOCK or name in OUT:
                close()
            for k in range(len(stack) - 1, 0, -1):
                if stack[k][0] == name:
                    del stack[k:]
                    break
                if stack[k][0] in OUT and name not in ("body", "html") and name not in OUT:
                    break  # an end tag doesn't reach out of a menu, form, ...
            continue
        if name in RAW:
            stop = re.compile(rf"</{name}\s*>", re.I).search(page, at)
            at = stop.end() if stop else len(page)
            continue
        if name in BLOCK or name in OUT:
            close()
            if name in PARAGRAPH_ENDS and "p" in (x[0] for x in stack[-4:]):
                for k in range(len(stack) - 1, 0, -1):
                    if stack[k][0] == "p":
                        del stack[k:]
                        break
                    if stack[k][0] in BLOCK:
                        break
        if name == "br":
            parts.append(" ")
        if name in VOID:
            continue
        _, dropped, article, link, _ = stack[-1]
        words = _hints(attrs) if attrs else frozenset()
        marked = bool(words & MARKS) and name not in ("body", "html") or bool(attrs and _HIDDEN.search(attrs))
        if name in ("article", "main") and not words & READER and not marked:
            dropped, article = dropped and any(x[0] in OUT for x in stack), True
        elif name in OUT or marked or name == "header" and not article:
            dropped = True
        if name in ("li", "td", "th", "tr", "dd", "dt", "option"):
            for k in range(len(stack) - 1, 0, -1):
                if stack[k][0] == name:
                    del stack[k:]
                    _, dropped0, article, link, _ = stack[-1]
                    dropped = dropped0 or marked
                    break
                if stack[k][0] in ("ul", "ol", "table", "dl", "menu", "select", "tbody", "thead", "tr"):
                    break
        opened += 1
        stack.append((name, dropped, article, link or name == "a", opened))
    say(page[at:])
    close()
    return out


def distribution(weight: list[int], around: list[int], window: int = WINDOW) -> tuple[list[int], list[int]]:
    """(window sums, line of each or -1): lines in page order, with ``window`` empty ones wherever the element around them changes."""
    spread, line = [], []
    for k, w in enumerate(weight):
        if k and around[k] != around[k - 1]:
            spread += [0] * window
            line += [-1] * window
        spread.append(w)
        line.append(k)
    total = [0]
    for w in spread:
        total.append(total[-1] + w)
    n = len(spread)
    return [total[min(n, i + window)] - total[i] for i in range(n)], line


def main_text(page: str | None, surge: float = SURGE, share: float = SURGE_SHARE) -> str:
    """The kept lines of a page, joined by line feeds.  With ``share`` 0 any rise is a surge."""
    if not page:
        return ""
    rows = lines(page)
    marked = any(article for _, _, article, _, _ in rows)
    weight = [(len(text) if article else 0) if marked else w for text, w, article, _, _ in rows]
    block, line = distribution(weight, [0 if marked else x[4] for x in rows])
    least = 0 if marked else min(surge, share * max(block, default=0)) if share else 0
    own: dict[int, list[int]] = {}  # the lines that weigh, by the element around them
    for k, w in enumerate(weight):
        if w > 0:
            own.setdefault(rows[k][4], []).append(k)
    kept = [False] * len(rows)
    i = 0
    while i < len(block):
        if block[i] == 0:
            i += 1
            continue
        dive = i  # a surge begins here and lasts until a whole window is empty
        while dive < len(block) and block[dive] > 0:
            dive += 1
        if max(block[i:dive]) >= least:
            inside = [k for k in line[i:dive] if k >= 0 and weight[k] > 0]
            kept[inside[0] : inside[-1] + 1] = [True] * (inside[-1] + 1 - inside[0])
            for a in {rows[k][4] for k in inside}:
                first, last = own[a][0], own[a][-1]
                kept[first : last + 1] = [True] * (last + 1 - first)
        i = dive
    return "\n".join(text for (text, _, article, dropped, _), k in zip(rows, kept, strict=True) if k and (article if marked else not dropped))


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches, "html"):
        text = [main_text(h) for h in b.column(b.schema.get_field_index("html")).to_pylist()]
        cols = [b.column(b.schema.get_field_index("page_id")), b.column(b.schema.get_field_index("url"))]
        yield pa.RecordBatch.from_arrays([*cols, pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], ["page_id", "url", "text", "n_chars"])


def extracted(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars."""
    p = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return p.mapInArrow(_extract, "page_id bigint, url string, text string, n_chars bigint")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extracted(spark.read.parquet(f"{sf_dir}/pages.parquet"))
