"""Main text of HTML pages by line-block distribution.

Markup is stripped to lines: a block element's text is a line, and a part that
is no article text (menu, header, form, advert, comments, ...) leaves blank lines.  The
text lengths of sliding windows of lines surge where an article begins and dive to nothing
where it ends or is cut by such a part; what lies between is kept.  An article element is a hint: it bounds
the runs and its own lines need no surge, but only on a page whose fullest window lies in one.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Element names, in groups.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = set("address article blockquote body br center dd details dir div dl dt fieldset figcaption figure h1 h2 h3 h4 h5 h6 hr html li main ol p pre section summary table tbody td tfoot th thead tr ul".split())
DROP = set("aside button canvas datalist dialog footer form frame head header iframe map math menu nav noframes noscript object option select svg template textarea video audio".split())
RAW = re.compile(r"<!--.*?(?:-->|\Z)|<(script|style|title|textarea|xmp|noembed|noframes)\b[^>]*>.*?(?:</\1\s*>|\Z)|<!\[CDATA\[.*?\]\]>", re.DOTALL | re.IGNORECASE)
TAG = re.compile(r"""<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)>|<[!?][^>]*>""")
NAMED = re.compile(r"""(?:\s|^)(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.IGNORECASE)
BOILER = re.compile(r"(?:^|[\s_-])(?:ads?|advert\w*|sponsor\w*|promo\w*|banner|cookies?\w*|consent|gdpr|notice|alert|popup|modal|newsletter|subscribe|signup|login|nav\w*|menu|breadcrumbs?|sidebar|side|widget|footer|header|masthead|copyright|comments?|comment-list|replies|disqus|respond|share|sharing|social|related|recommended|pagination|pager|toolbar|search\w*|complementary|contentinfo|hidden)(?=$|[\s_-]|\d)", re.IGNORECASE)
CLOSES = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
HIDDEN = re.compile(r"(?:^|\s)hidden(?:\s|=|$)|display\s*:\s*none|aria-hidden\s*=\s*[\"']?true", re.IGNORECASE)
WINDOW = 3


def _boiler(name: str, attributes: str) -> bool:
    if name in DROP:
        return True
    if name in ("body", "html", "article", "main") or not attributes:
        return False
    return bool(HIDDEN.search(attributes)) or any(BOILER.search(next(x for x in m if x is not None and x != "") if any(m) else "") for m in NAMED.findall(attributes))


def lines(page: str) -> list[tuple[str, bool]]:
    """(text, lies in an article element) per line; dropped parts leave ``WINDOW`` blank lines."""
    page = RAW.sub(lambda m: " " if m[0].startswith("<!--") else "", page.replace("\x00", ""))
    out, buffer, open_, skip, inside, at = [], [], [], 0, 0, 0

    def flush() -> None:
        text = " ".join(entities.unescape("".join(buffer)).split())
        buffer.clear()
        if text:
            out.append((text, inside > 0))

    for m in TAG.finditer(page):
        if not skip and m.start() > at:
            buffer.append(page[at : m.start()])
        at = m.end()
        if m[2] is None:
            continue
        name, closing = m[2].lower(), bool(m[1])
        if name in VOID:
            if not skip and name in ("br", "hr"):
                buffer.append(" ") if name == "br" else flush()
            continue
        if not closing:
            if name in CLOSES and open_ and open_[-1][0] in CLOSES[name] and not open_[-1][1]:
                open_.pop()
            boiler = _boiler(name, m[3] or "")
            if not skip and (name in BLOCK or boiler):
                flush()
            if boiler and not skip:
                out.extend([("", False)] * WINDOW)
            if (m[3] or "").endswith("/"):
                continue
            open_.append((name, boiler))
            skip += boiler
            inside += name in ("article", "main") and not skip
        else:
            if not any(n == name for n, _ in open_):
                continue
            if not skip and name in BLOCK:
                flush()
            while open_:
                n, boiler = open_.pop()
                if boiler:
                    skip -= 1
                elif not skip and n in ("article", "main"):
                    flush()
                    inside -= 1
                if n == name:
                    break
    if not skip and at < len(page):
        buffer.append(page[at:])
    flush()
    return out


def _runs(rows: list[tuple[str, bool]], bounded: bool) -> list[tuple[int, int]]:
    """[first, stop) of stretches without a blank line, if ``bounded`` also cut where an article element begins or ends."""
    out, i = [], 0
    for j in range(len(rows) + 1):
        if j == len(rows) or not rows[j][0] or (bounded and j > i and rows[j][1] != rows[i][1]):
            if j > i:
                out.append((i, j))
            i = j + (j < len(rows) and not rows[j][0])
    return out


def _sums(rows: list[tuple[str, bool]]) -> list[int]:
    """Text lengths of the windows that begin at each line."""
    sizes = [len(t) for t, _ in rows]
    return [sum(sizes[a : a + WINDOW]) for a in range(len(sizes))]


def extract(page: str | None, enough: int = 80) -> str:
    """The main text: kept lines joined by a blank line; empty for null, for no text and where no window holds ``enough``."""
    if not page:
        return ""
    rows = lines(page)
    runs = _runs(rows, True)
    peaks = {side: max((max(_sums(rows[i:j])) for i, j in runs if rows[i][1] == side), default=0) for side in (True, False)}
    hinted = peaks[True] > 0 and peaks[True] >= peaks[False]
    kept = []
    for i, j in runs if hinted else _runs(rows, False):
        # i + surge is the surge, j the dive: windows beyond it hold nothing
        surge = 0 if hinted and rows[i][1] else next((a for a, n in enumerate(_sums(rows[i:j])) if n >= enough), j - i)
        kept += [text for text, _ in rows[i + surge : j]]
    return "\n\n".join(kept)


def main_text(pages: DataFrame, enough: int = 80) -> DataFrame:
    """(page_id, url, text, n_chars) per row of ``pages(page_id, url, html)``; null html gives empty text; rows that repeat stay."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [extract(x.as_py(), enough) for x in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), "html")
    return rows.mapInArrow(run, "page_id long, url string, text string, n_chars long")
