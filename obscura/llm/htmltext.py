"""Main text of web pages: the contiguous region of greatest score.

A page is a sequence of text runs and tags. Each word of a run scores one, or minus
one inside an element that never holds main text (menus, notices, forms and the
like, known by tag or by class, id or role); the first article or main inside such
an element is no part of it, headings and paragraphs are dropped by none of their
attributes. Each tag scores a negative weight, and
one linear scan finds the region of greatest sum. The tag weights are fitted on
labelled pages, in which an ``article`` or ``main`` element marks the region: as
long as another region scores as much as the labelled one, the tags by which the
two differ share the deficit (passive-aggressive steps).

The text of the region is given block by block: character references decoded, white
space folded, empty blocks left out, one line feed between blocks.

Defined results: a null or empty page, and one without words, gives an empty text;
among regions of equal score the first that ends, from its earliest start, wins;
repeated rows are handled one by one; an empty table gives an empty result; only
``page_id``, ``url`` and ``html`` are looked at. Without labelled pages every tag
weighs ``DEFAULT``.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from obscura.llm.common import batch, bounded_sample

#: Pages that are looked at for labelled ones to fit the weights on, at most; chosen by the hash of their id.
TRAINING_PAGES = 400
ROUNDS = 5
DEFAULT = -0.5
LEAST, MOST = -400.0, -0.05

#: Elements without main text, elements that start a block, attribute words of boilerplate.
RAW = ("script", "style", "textarea", "title", "noscript", "template", "iframe", "svg", "select", "button")
DROPPED = frozenset("nav footer aside form dialog menu head".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head "
    "header hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split()
)
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
#: Elements of text, which class, id and role do not drop.
KEPT = frozenset("h1 h2 h3 h4 h5 h6 p".split())
_NOISE = re.compile(
    r"ads?|advert\w*|sponsor\w*|promo\w*|sidebar|widget|menu|nav|navbar|navigation|breadcrumbs?|footer|masthead|"
    r"banner|cookies?|consent|notice|gdpr|popup|modal|newsletter|subscribe|share|social|related|recommend\w*|comments?|disqus|respond|replies|"
    r"complementary|contentinfo|pagination|login|signup|search",
    re.I,
)
_NAME = re.compile(r"<(/?)([a-zA-Z][\w:-]*)")
_SPECIAL = re.compile("[>\"']")
_CLOSE = {name: re.compile(rf"</{name}\s*>", re.I) for name in RAW}
_ATTR = re.compile(r"\b(?:class|id|role|aria-label)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)

Token = tuple[str, str, bool]  # kind ("" for text), text or tag name, inside an element without main text


def noisy(value: str) -> bool:
    """Whether some token of an attribute is made of words of boilerplate alone."""
    return any(all(map(_NOISE.fullmatch, re.split("[_-]+", x))) for x in value.replace("side-bar", "sidebar").split())


class Scanner:
    """Cuts a page into runs of text and tags, in time linear in its length.

    A tag ends at the first ``>`` outside quotes, or, if a quote never ends, at the
    first one. Comments, declarations and elements of code are left out; a script or
    style that never ends runs to the end of the page, of other such elements, and of
    those that close themselves, only the tag is left out.
    """

    def __init__(self, page: str) -> None:
        self.page = page
        self.ends: dict[int, int] = {}  # where a tag ends whose next quote or end is at a place; -1: nowhere
        self.near = (0, -1)  # no quote or end of a tag lies between these places

    def special(self, k: int) -> int:
        lo, hi = self.near
        if not lo <= k <= hi:
            m = _SPECIAL.search(self.page, k)
            self.near = lo, hi = k, m.start() if m else len(self.page)
        return hi

    def tag_end(self, k: int) -> int:
        page, trail, out = self.page, [], -1
        while (p := self.special(k)) < len(page):
            if p in self.ends:
                out = self.ends[p]
                break
            trail.append(p)
            if page[p] == ">":
                out = p
                break
            q = page.find(page[p], p + 1)
            if q < 0:
                break
            k = q + 1
        for p in trail:
            self.ends[p] = out
        return out

    def __iter__(self) -> Iterator[tuple[str, str, bool, str]]:
        """(text, "", False, "") or (attributes, name, closing, "/" if it closes itself)."""
        page, at = self.page, 0
        endless: set[str] = set()
        while at < len(page):
            lt = page.find("<", at)
            if lt != at:
                yield page[at : lt if lt >= 0 else len(page)], "", False, ""
                if lt < 0:
                    return
            at = lt
            if page.startswith("<!--", at):
                end = page.find("-->", at + 4)
                at = end + 3 if end >= 0 else len(page)
                continue
            m = _NAME.match(page, at)
            if not m and page[at + 1 : at + 2] not in ("!", "?"):
                yield "<", "", False, ""
                at += 1
                continue
            end = self.tag_end(m.end()) if m else -1
            if end < 0:
                end = page.find(">", at)
                if end < 0:
                    yield page[at:], "", False, ""
                    return
            at = end + 1
            if not m:
                continue
            name, closing, own = m[2].lower(), bool(m[1]), "/" if page[end - 1] == "/" else ""
            if name in _CLOSE and not closing:
                close = None if own or name in endless else _CLOSE[name].search(page, at)
                if close:
                    at = close.end()
                elif not own:
                    endless.add(name)
                    if name in ("script", "style"):
                        return
                continue
            yield page[m.end() : end], name, closing, own


def tokens(page: str) -> list[Token]:
    """Text runs and tags of a page; ``/name`` closes."""
    out: list[Token] = []
    dropped = ""  # the element that is being left out, and how deep its name is nested
    depth = 0
    level = {"article": 0, "main": 0}
    held: list[tuple[str, int, str, int]] = []  # the region that interrupts a drop, its level, the drop
    seen: set[str] = set()
    for s, name, closing, own in Scanner(page):
        if not name:
            out.append(("", s, bool(dropped)))
            continue
        if name in level:
            level[name] = max(0, level[name] + (-1 if closing else 1))
            if closing and held and held[-1][0] == name and level[name] <= held[-1][1]:
                _, _, dropped, depth = held.pop()
                out.append((name, "/" + name, False))
                continue
            if not closing and dropped and name not in seen:
                held.append((name, level[name] - 1, dropped, depth))
                dropped = ""
            if not closing:
                seen.add(name)
        if dropped:
            if name == dropped:
                depth += -1 if closing else 1
            if depth == 0 or closing and name in ("article", "main", "body"):
                dropped = ""
            out.append((name, "/" + name if closing else name, True))
            continue
        if not closing and name not in VOID and name not in ("html", "body", "article", "main"):
            left = name in DROPPED or name == "header" and not any(level.values())
            left = left or name not in KEPT and any(noisy(next(filter(None, a), "")) for a in _ATTR.findall(s))
            if left and not own:
                dropped, depth = name, 1
        out.append((name, "/" + name if closing else name, bool(dropped)))
    return out


def best(found: list[Token], weights: dict[str, float], counts: list[int]) -> tuple[int, int, float]:
    """[start, stop) and score of the best region: one scan."""
    top, span, run, start = 0.0, (0, 0), 0.0, 0
    for k, (kind, name, out) in enumerate(found):
        if run <= 0:
            run, start = 0.0, k
        run += weights.get(name, DEFAULT) if kind else -counts[k] if out else counts[k]
        if run > top:
            top, span = run, (start, k + 1)
    return *span, top


def words(found: list[Token]) -> list[int]:
    return [0 if kind else len(text.split()) for kind, text, _ in found]


def labelled(found: list[Token]) -> tuple[int, int] | None:
    """The region inside the first article or main element."""
    for name in ("article", "main"):
        opened = next((k for k, t in enumerate(found) if t[0] and t[1] == name), None)
        if opened is not None:
            closed = max((k for k, t in enumerate(found) if t[1] == "/" + name and t[0]), default=len(found))
            return opened + 1, max(closed, opened + 1)
    return None


def fit(pages: list[str]) -> dict[str, float]:
    """Weights of tags from labelled pages."""
    weights: dict[str, float] = {}
    train = [(f, g, words(f)) for f in map(tokens, pages) if (g := labelled(f))]
    for _ in range(ROUNDS):
        wrong = 0
        for found, (a, b), counts in train:

            def score(x: int, y: int, found: list[Token] = found, counts: list[int] = counts) -> float:
                return sum(weights.get(n, DEFAULT) if k else -c if out else c for (k, n, out), c in zip(found[x:y], counts[x:y], strict=True))

            s, e, top = best(found, weights, counts)
            change: dict[str, int] = {}
            for lo, hi, step in ((s, e, 1), (a, b, -1)):
                for k, n, _ in found[lo:hi]:
                    if k:
                        change[n] = change.get(n, 0) + step
            change = {n: c for n, c in change.items() if c}
            text = lambda x, y, found=found: [t for k, t, out in found[x:y] if not k and not out and t.strip()]
            if not change or text(s, e) == text(a, b):
                continue
            wrong += 1
            tau = (top - score(a, b) + 1) / sum(c * c for c in change.values())
            for n, c in change.items():
                weights[n] = min(MOST, max(LEAST, weights.get(n, DEFAULT) - tau * c))
        if not wrong:
            break
    return weights


def extract(page: str | None, weights: dict[str, float]) -> str:
    """The main text of a page."""
    found = tokens(page or "")
    start, stop, _ = best(found, weights, words(found))
    blocks: list[str] = []
    held: list[str] = []
    for kind, text, out in [*found[start:stop], ("p", "p", False)]:
        if kind in BLOCKS:
            if folded := " ".join(html.unescape("".join(held)).split()):
                blocks.append(folded)
            held = []
        elif kind == "br":
            held.append(" ")
        elif not kind and not out:
            held.append(text)
    return "\n".join(blocks)


def main_text(pages: DataFrame, training_pages: int = TRAINING_PAGES) -> DataFrame:
    """page_id, url, text and n_chars of every page."""
    rows = pages.select(F.col("page_id").cast("bigint").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    sample = bounded_sample(rows, "page_id", "html", training_pages)
    weights = fit([x for x in sample if labelled(tokens(x))])
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [extract(h, weights) for h in b.column("html").to_pylist()]
            yield batch({"page_id": b.column("page_id"), "url": b.column("url"), "text": texts, "n_chars": [len(t) for t in texts]}, schema)

    return rows.mapInArrow(run, "page_id bigint, url string, text string, n_chars bigint")
