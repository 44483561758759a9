"""HTML main text by two passes of block rules.

A tokenizer cuts the page into blocks and notes, for each, its words, the share of letters in links, its
stop-word density and the regions it lies in.  Pass one decides blocks: boilerplate regions and link-heavy
blocks are out, long blocks and those with many stop words are in, headings and short ones stay open.  Pass
two gives an open block the label of its nearest decided neighbours on its own side of an ``article`` or
``main``.  Such an element is only a hint: its blocks with few stop words stay open instead of out, and its
open blocks are out only if all decided neighbours are.  Blocks outside it are judged as on any page.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame

# Element and word lists.
RAW = frozenset("script style noscript template textarea title svg math iframe object canvas select option button head".split())
BOILERPLATE = frozenset("nav header footer aside form menu dialog fieldset figure".split())
BLOCKS = frozenset(
    "address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CLOSES_P = BLOCKS - {"html", "head", "body"}
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
SIGNS = re.compile(
    r"(?:^|[\s_-])(?:ads?|adverts?|advertisements?|advertising|adsense|banners?|sponsor(?:ed)?|promos?|promotions?|nav|navbar|navigation|menus?|breadcrumbs?|header|masthead|topbar|footer|sidebars?|side|aside|widgets?|"
    r"cookies?|consent|gdpr|notices?|alerts?|popups?|modals?|overlays?|newsletters?|subscribe|subscription|signup|login|search|comments?|replies|respond|disqus|discussion|related|recommended|recommendations|share|sharing|social|pagination|pager|copyright|legal)"
    r"(?:$|[\s_-])",
    re.I,
)
STOP_WORDS = frozenset(
    "a an and are as at be by for from he her his i in is it not of on or she that the their they this to was we were which with you your "
    "au aux avec ce ces dans de des du elle en est et il ils je la le les leur mais ne nous ou par pas pour qui que se ses son sur un une vous "
    "als auch auf aus bei das dem den der des die ein eine er es für haben ich im in ist mit nicht sich sie sind und von war wie zu "
    "al como con de del el ella en es ese esta este la las lo los más no para pero por que se sin su sus un una y ya".split()
)
TOKEN = re.compile(r"<!--.*?(?:-->|$)|<!\[CDATA\[.*?(?:\]\]>|$)|<[!?][^>]*(?:>|$)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|$)", re.S)
MARKS = re.compile(r"(?<![\w-])(class|id|role|hidden|style|aria-hidden)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+)))?", re.I)
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar".split())

SHORT_WORDS, LONG_WORDS = 10, 30
LOW_STOPS, HIGH_STOPS = 0.12, 0.25
MAX_LINKS = 0.33


@dataclass
class Block:
    text: str
    links: int
    heading: bool
    out: bool
    main: bool


def drops(name: str, attributes: str) -> bool:
    """Whether an element's name or attributes mark its content as boilerplate."""
    if name in BOILERPLATE:
        return True
    if not attributes or "=" not in attributes and "hidden" not in attributes:
        return False
    for key, a, b, c in MARKS.findall(attributes):
        key, value = key.lower(), a or b or c
        if key in ("class", "id") and name not in ("html", "body", "article", "main") and SIGNS.search(re.sub(r"(?<=[a-z])(?=[A-Z])", "-", value)):
            return True
        if key == "role" and value.lower() in ROLES or key == "hidden" or key == "aria-hidden" and value.lower() == "true" or key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
            return True
    return False


def blocks_of(page: str) -> list[Block]:
    """Blocks of a page in order; markup may be broken or cut off."""
    out: list[Block] = []
    stack: list[tuple[str, bool, bool]] = []  # name, dropped, in a main part
    parts: list[str] = []
    links, in_link, heading = 0, 0, False

    def flush() -> None:
        nonlocal parts, links, heading
        text = " ".join(html.unescape("".join(parts)).split())
        if text:
            top = stack[-1] if stack else ("", False, False)
            out.append(Block(text, links, heading, top[1], top[2]))
        parts, links, heading = [], 0, False

    at, low = 0, None
    while True:
        m = TOKEN.search(page, at)
        piece = page[at : m.start() if m else len(page)]
        if piece:
            parts.append(piece)
            if in_link:
                links += len("".join(html.unescape(piece).split()))
        if not m:
            break
        at = m.end()
        name = (m[2] or "").lower()
        if not name:
            continue
        if m[1]:
            if name == "a":
                in_link = max(0, in_link - 1)
            if name in BLOCKS:
                flush()
            depth = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == name), -1)
            if depth >= 0 and name in BLOCKS:
                if any(x[0] == "a" for x in stack[depth:]):
                    in_link = 0
                del stack[depth:]
            elif depth >= 0 and not any(x[0] in BLOCKS for x in stack[depth:]):
                del stack[depth:]
            continue
        if name in RAW and name != "head":
            low = page.lower() if low is None else low
            end = low.find(f"</{name}", at)
            if not m[3].rstrip().endswith("/"):
                at = len(page) if end < 0 and name in ("script", "style", "textarea", "title") else at if end < 0 else (low.find(">", end) + 1 or len(page))
            continue
        if name == "br":
            parts.append(" ")
            continue
        if name in BLOCKS:
            flush()
            if name in CLOSES_P:
                inner = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] in BLOCKS), -1)
                if inner >= 0 and (stack[inner][0] == "p" or stack[inner][0] == name and name in ("li", "dd", "dt", "tr", "td", "th", "option")):
                    del stack[inner:]
                    in_link = 0
            heading = name in HEADINGS
        if name in VOID or m[3].rstrip().endswith("/") and name not in BLOCKS:
            continue
        if name == "a":
            in_link += 1
        above = stack[-1] if stack else ("", False, False)
        dropped = above[1] or drops(name, m[3])
        if name in ("header", "figure") and above[2] and not above[1] and not drops("div", m[3]):
            dropped = False  # an article's own heading
        stack.append((name, dropped, above[2] or name in ("article", "main")))
    flush()
    return out


def decide(block: Block) -> bool | None:
    """First pass: in, out or open."""
    letters = len(block.text.replace(" ", ""))
    density = block.links / max(1, letters)
    if block.out or density > MAX_LINKS and not (block.heading and block.main):
        return False
    words = block.text.split()
    stops = sum(w.strip(".,;:!?()\"'").lower() in STOP_WORDS for w in words) / len(words)
    if block.heading or len(words) < SHORT_WORDS:
        return None
    if stops >= HIGH_STOPS or len(words) >= LONG_WORDS and stops >= LOW_STOPS:
        return True
    return None if block.main or stops >= LOW_STOPS or len(words) >= LONG_WORDS else False


def neighbours(blocks: list[Block], first: list[bool | None]) -> list[int | None]:
    """For each block, the last one before it that is decided, is no boilerplate region's and lies on its side of a main part."""
    out, last = [], {}
    for i, (block, label) in enumerate(zip(blocks, first, strict=True)):
        out.append(last.get(block.main))
        if label is not None and not block.out:
            last[block.main] = i
    return out


def labels(blocks: list[Block]) -> tuple[list[bool | None], list[bool]]:
    """What the first pass says of each block, and whether it stays in the end."""
    first = [decide(b) for b in blocks]
    before = neighbours(blocks, first)
    after = [None if j is None else len(blocks) - 1 - j for j in neighbours(blocks[::-1], first[::-1])][::-1]
    final = []
    for i, (block, label) in enumerate(zip(blocks, first, strict=True)):
        if label is None:
            sides = [j for j in (before[i], after[i]) if j is not None]
            if block.main:
                label = not sides or any(first[j] for j in sides)
            elif block.heading:
                label = after[i] is not None and bool(first[after[i]])
            elif sides:
                near = min(abs(j - i) for j in sides)
                label = any(first[j] for j in sides if abs(j - i) == near)
            else:
                label = len(block.text.split()) >= SHORT_WORDS
        final.append(label)
    return first, final


def extract(page: str | None) -> str:
    """Main text of a page, blocks joined by newlines."""
    blocks = blocks_of(page or "")
    return "\n".join(block.text for block, stays in zip(blocks, labels(blocks)[1], strict=True) if stays)


def extract_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page row, from its whole html.

    Null, empty and contentless html give an empty text and 0.  Repeated rows stay repeated; other columns
    are not read; an empty table gives an empty result; null ids and urls are passed on.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [extract(h.as_py()) for h in batch["html"]]
            yield pa.RecordBatch.from_arrays(
                [batch["page_id"], batch["url"], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"]
            )

    kind = dict(pages.dtypes)["page_id"]
    return pages.select("page_id", "url", "html").mapInArrow(run, f"page_id {kind}, url string, text string, n_chars long")
