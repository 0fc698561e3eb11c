"""Main text of web pages by line-block distribution.

Markup is stripped into lines (one a block element), and weighs them: a line's weight is its length where
it can be content, but 0 inside scripts, styles, menus, footers, sidebars, forms, notices, adverts and reader
comments and, on pages that mark their article, outside of it; in a marked article SURGE is added, so that no
short part of it is lost. The weights are summed over windows of three lines. Text surges where a window
rises over a threshold (lower on pages with little text) and dives where a window is empty. Lines between
the first surge and the dive after the last one are kept where they have weight. This holds for all pages,
marked or not.

Cases: null and empty pages, pages without tags or with text outside of any block, unclosed and crossing
elements have results; a page of mere boilerplate gives an empty text. Repeated rows give equal texts.
Extra columns pass through `extract`, which replaces columns that are called ``text`` or ``n_chars``.
"""

from __future__ import annotations

import html
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from fusekit.llm.blocks import map_chunks
from fusekit.session import table

WINDOW = 3
SURGE = 80

_TAG = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>|<(?P<raw>script|style|noscript|template|svg|iframe|textarea|select|math|object|canvas|audio|video)\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*(?:/>|>.*?(?:</(?P=raw)\s*>|\Z))"
    r"|<(?P<close>/?)(?P<name>[a-zA-Z][a-zA-Z0-9:-]*)(?P<rest>(?:[^<>\"']|\"[^\"<>]*\"|'[^'<>]*')*|[^<>]*)>",
    re.S | re.I,
)
_NAMED = re.compile(r"\b(?:class|id|role|aria-label)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html li main menu nav ol p pre section summary table tbody tfoot thead title tr ul".split()
)
_SPACED = frozenset("br td th option img".split())
_SKIPPED = frozenset("head title nav footer aside form menu button dialog label".split())
#: Words of class and id names by which pages mark what isn't their article.
_MARKS = frozenset(
    "ad ads adv advert adverts advertisement advertising banner breadcrumb breadcrumbs comment comments commentlist consent cookie cookies disclaimer discussion disqus gdpr login masthead menu modal nav navbar navigation newsletter notice notices notification overlay pagination paywall popup promo promoted promotion reader reactions recommended related replies reply search share sharing sidebar signup skip social sponsor sponsored subscribe subscription teaser toolbar tracking widget".split()
)
_OUTER_MARKS = frozenset("contentinfo bottom copyright footer header legal top topbar".split())


def _is_marked(rest: str, words: frozenset[str]) -> bool:
    for m in _NAMED.finditer(rest):
        if not words.isdisjoint(re.split(r"[^a-z0-9]+", re.sub(r"(?<=[a-z])(?=[A-Z])", "-", m[1] or m[2] or m[3] or "").lower())):
            return True
    return False


def _closings(tags: list) -> dict[int, int]:
    """For each opening tag the place of the tag that closes it, by name and depth."""
    open_at: dict[str, list[int]] = {}
    out: dict[int, int] = {}
    for i, (_, _, name, close, _) in enumerate(tags):
        if name in _VOID or not name:
            continue
        if not close:
            open_at.setdefault(name, []).append(i)
        elif open_at.get(name):
            out[open_at[name].pop()] = i
    return out


def lines_of(page: str) -> list[tuple[str, int]]:
    """Text lines in page order with their weights."""
    tags = [(m.start(), m.end(), (m["name"] or "").lower(), bool(m["close"]), m["rest"] or "") for m in _TAG.finditer(page)]
    closing = _closings(tags)
    opens = [(i, t[2]) for i, t in enumerate(tags) if t[2] and not t[3]]
    articles = [i for i, name in opens if name == "article"] or [i for i, name in opens if name == "main" or 'role="main"' in tags[i][4]]
    wanted = {i: closing.get(i, len(tags)) for i in articles if not _is_marked(tags[i][4], _MARKS)}
    holds = sorted(i for i, name in opens if name in ("article", "main", "h1"))
    skip_until, inside_until, body = -1, -1, 0
    lines: list[tuple[str, int]] = []
    text: list[str] = []
    live = True

    def flush():
        if text:
            line = " ".join(html.unescape("".join(text)).split())
            if line:  # white space between tags is no line
                lines.append((line, len(line) + (SURGE if wanted else 0) if live else 0))
            text.clear()

    for i, (start, end, name, close, rest) in enumerate(tags):
        if start > body:
            text.append(page[body:start])
        body = end
        if not name:
            continue
        if name in _BLOCK or i == skip_until or i == inside_until:
            flush()
        elif name in _SPACED:
            text.append(" ")
        if not close and i > skip_until:
            last = closing.get(i)
            if i in wanted:
                inside_until = max(inside_until, wanted[i])
            marked = name in _SKIPPED or (name == "header" and i > inside_until) or _is_marked(rest, _MARKS) or (i > inside_until and _is_marked(rest, _OUTER_MARKS))
            if marked and name not in ("body", "html", "article", "main") and name not in _VOID:
                if last is None and name in ("footer", "aside") and not any(h > i for h in holds):
                    last = len(tags)
                whole = name in ("head", "title", "nav", "footer", "aside", "form", "button")
                if last is not None and (whole and not any(i < h < last and tags[h][2] != "h1" for h in holds) or not any(i < h < last for h in holds)):
                    flush()
                    skip_until = last
            elif marked and name == "article" and last is not None:
                flush()
                skip_until = last
        now = i >= skip_until and (not wanted or i < inside_until)
        if now != live:
            flush()
            live = now
    text.append(page[body:])
    if not tags:
        live = True
    flush()
    return lines


def regions(weights: list[int], window: int = WINDOW, surge: int = SURGE) -> list[tuple[int, int]]:
    """Half-open runs of lines between a dive and the next, each with a surge."""
    sums, total = [], sum(weights[: window - 1])
    for i in range(len(weights)):
        total += weights[i + window - 1] if i + window - 1 < len(weights) else 0
        sums.append(total)
        total -= weights[i]
    if not any(sums):
        return []
    least, out, begin = min(surge, max(sums) // 2), [], None
    for i, value in enumerate([*sums, 0]):
        if value and begin is None:
            begin = i
        elif not value and begin is not None:
            if max(sums[begin:i]) > least:
                out.append((begin, i))
            begin = None
    return out


def main_text(page: str | None) -> str:
    lines = lines_of(page or "")
    found = regions([weight for _, weight in lines])
    if not found:
        return ""
    return "\n\n".join(line for line, weight in lines[found[0][0] : found[-1][1]] if weight)


def extract(pages: DataFrame, html_column: str = "html") -> DataFrame:
    """The rows with ``text`` (the main text) and ``n_chars`` in place of the html."""
    kept = [c for c in pages.columns if c not in ("text", "n_chars", html_column)]

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = [main_text(p) for p in batch.column(html_column).to_pylist()]
        return pa.RecordBatch.from_arrays([*(batch.column(c) for c in kept), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=[*kept, "text", "n_chars"])

    schema = T.StructType([*(pages.schema[c] for c in kept), T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])
    return map_chunks(pages.select(*kept, html_column), each, schema, html_column)


def op3_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
