"""Main text of web pages by two passes of block rules.

A page is cut into blocks at block-level tags; white space inside a block is one space.  The first pass classifies each
block by where it stands (menus, headers, footers, sidebars, notices, adverts, forms, comments are out), by the share of its
text inside links, its length, and the density of stop words in any of four languages.  Short blocks, and blocks between the
thresholds, stay undecided.  In the second pass these inherit the label of their nearest decided neighbours: good if the
nearest on both sides are good, or if the only ones in reach or the nearer one is.

Inside an article or main element the prior is reversed: a block there needs a reason to go, none to stay, so prose without
stop words is kept.  A block there that is mostly links is undecided: it stays only between good blocks.

Edge cases: a null or empty page gives an empty text; unclosed and stray tags, comments and a page that ends inside a tag are
read as browsers do; repeated rows give equal texts; other columns are carried through untouched.
"""

from __future__ import annotations

import html as entities
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from gridknn.llm.common import tidy

#: Frequent function words of English, French, German and Spanish.
STOP_WORDS = frozenset(
    """a about after all also an and any are as at be because been but by can could did do does for from had has have he her his how i if in into is it its
    more most no not of on one or other our out she so some such than that the their them then there these they this to up was we were what when which who will with would you your
    au aux avec ce ces cette comme dans de des du elle en est et il ils je la le les leur lui mais ne nous on ou par pas plus pour qu que qui sa se ses son sont sur tout un une vous
    aber als am auch auf aus bei bin bis das dass dem den der des die durch ein eine einem einen einer es für hat ich im in ist mit nach nicht noch nur oder sich sie sind so über um und uns von vor war wie wir zu zum zur
    al con como del el ella en era es esta este fue ha hay la las lo los más me mi muy no nos para pero por que se ser si sin sobre su sus también tiene un una uno y ya""".split()
)
#: Elements whose content is no text of the page.
SILENT = frozenset("script style noscript template iframe svg math canvas object embed audio video map head title select option textarea button".split())
RAW = frozenset("script style textarea title noscript iframe xmp noembed noframes".split())
OUTSIDE = frozenset("nav footer aside form dialog menu fieldset legend".split())
BLOCK = frozenset(
    """address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main
    menu nav ol optgroup option p pre section summary table tbody td tfoot th thead tr ul caption""".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Class and id words that name page furniture.
FURNITURE = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|adslot|adsense|sponsor\w*|promo\w*|banner|cookies?\w*|consent|gdpr|notices?|notification|alert|popup|modal|overlay|newsletter|subscri\w+|sidebar|side|widget|related|recommend\w*|"
    r"shar(?:e|ing)\w*|social|comments?\w*|disqus|repl(?:y|ies)|responses?|discussion|footer|header|masthead|nav\w*|menu\w*|breadcrumbs?|pagination|pager|toolbar|login|signup|search|copyright|legal|disclaimer)(?:$|[\s_-])",
    re.I,
)
ROLES = frozenset("navigation banner contentinfo complementary search form alert dialog menu menubar toolbar".split())
TAG = re.compile(r"<!--.*?(?:--!?>|$)|<[!?][^>]*(?:>|$)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>=]|=\s*(?:\"[^\"]*(?:\"|$)|'[^']*(?:'|$)|[^\s\"'>][^\s>]*)?)*+)(?:>|$)|</[^>]*(?:>|$)", re.S)
ATTRIBUTE = re.compile(r"""\b(class|id|role|hidden|aria-label)\b(?:\s*=\s*("[^"]*"?|'[^']*'?|[^\s"'>]+))?""", re.I)
WORD = re.compile(r"\w+")

LENGTH_LOW, LENGTH_HIGH = 70, 200
STOP_LOW, STOP_HIGH = 0.20, 0.30
LINK_HIGH = 0.35
REACH = 200  # how far, in code points, an undecided block outside an article looks


class Block:
    __slots__ = ("label", "linked", "out", "parts", "text", "within")

    def __init__(self, out: int, within: bool):
        self.parts: list[tuple[str, bool]] = []
        self.out, self.within, self.label, self.text, self.linked = out, within, "", "", 0.0

    def close(self) -> bool:
        raw = "".join(p for p, _ in self.parts)
        self.text = " ".join(entities.unescape(raw).split())
        if self.text:
            self.linked = sum(len(p.strip()) for p, a in self.parts if a) / max(1, len(raw.strip()))
        return bool(self.text)


def blocks(page: str) -> list[Block]:
    found: list[Block] = []
    # Open elements: name; outside the main text (1 by a class or id, 2 by an element or role); inside an article.
    stack: list[tuple[str, int, bool]] = []
    opened: Counter = Counter()
    silent = links = 0
    current = Block(0, False)

    def start() -> None:
        nonlocal current
        if current.parts and current.close():
            found.append(current)
        _, out, within = stack[-1] if stack else ("", 0, False)
        current = Block(out, within)

    def pop(index: int) -> None:
        nonlocal silent, links
        for name, _, _ in stack[index:]:
            silent -= name in SILENT
            links -= name == "a"
            opened[name] -= 1
        del stack[index:]

    at, end = 0, len(page)
    while at < end:
        m = TAG.search(page, at)
        if (stop := m.start() if m else end) > at and not silent:
            current.parts.append((page[at:stop], links > 0))
        if not m:
            break
        at = max(m.end(), stop + 1)
        name = (m.group(2) or "").lower()
        if not name:
            continue
        if m.group(1):
            index = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == name), None) if opened[name] > 0 else None
            # A phrase element's end doesn't close the blocks around it.
            if index is not None and (name in BLOCK or not any(s[0] in BLOCK for s in stack[index + 1 :])):
                pop(index)
            elif index is not None:
                links -= name == "a"
                opened[name] -= 1
                stack[index] = ("", *stack[index][1:])
            if name in BLOCK:
                start()
            continue
        if name in VOID:
            if name == "br" and not silent:
                current.parts.append((" ", links > 0))
            elif name == "hr":
                start()
            continue
        if name in BLOCK:
            # A new block ends an open paragraph; a new item or cell ends its predecessor.
            closes = {"li": ("li", "ul", "ol"), "dd": ("dd", "dl"), "dt": ("dd", "dl"), "td": ("td", "tr"), "th": ("td", "tr"), "tr": ("tr", "table")}.get(name)
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == "p" or closes and stack[i][0] == closes[0]:
                    pop(i)
                    break
                if stack[i][0] in BLOCK:
                    break
        if name == "a" and opened["a"] > 0 and (open_ := [i for i, s in enumerate(stack) if s[0] == "a"]):
            links -= 1
            opened["a"] -= 1
            stack[open_[-1]] = ("", *stack[open_[-1]][1:])
        _, out, within = stack[-1] if stack else ("", 0, False)
        words = {k.lower(): (v or "").strip("\"'") for k, v in ATTRIBUTE.findall(m.group(3))} if m.group(3) else {}
        if name in ("article", "main") or words.get("role") in ("main", "article"):
            # A wrapper's class says nothing about the article in it.
            within, out = True, 0 if out == 1 else out
        elif name in OUTSIDE or name == "header" and not within or words.get("role") in ROLES or "hidden" in words:
            out = 2
        elif name not in ("html", "body", "h1") and words and (FURNITURE.search(words.get("class", "")) or FURNITURE.search(words.get("id", ""))):
            out = out or 1
        # A slash closes nothing but what stands in a drawing or formula.
        foreign = opened["svg"] > 0 or opened["math"] > 0
        if foreign and m.group(3).rstrip().endswith("/"):
            continue
        stack.append((name, out, within))
        opened[name] += 1
        silent += name in SILENT
        links += name == "a"
        if name in BLOCK:
            start()
        if name in RAW and not foreign:
            close = re.compile(rf"</{re.escape(name)}(?=[\s/>])", re.I).search(page, at)
            at = close.start() if close else end
    start()
    return found


def first_pass(b: Block) -> str:
    """good, bad, or undecided: near (leaning good), short, and linked (in an article, mostly links)."""
    if b.out or b.linked > LINK_HIGH and len(b.text) > 20 and not b.within:
        return "bad"
    if b.within:
        if b.linked > LINK_HIGH and len(b.text) > 20:
            return "linked"
        return "good" if len(b.text) >= LENGTH_LOW else "short"
    if b.text.startswith(("©", "&copy")):
        return "bad"
    if len(b.text) < LENGTH_LOW:
        return "bad" if b.linked else "short"
    words = WORD.findall(b.text.lower())
    density = sum(w in STOP_WORDS for w in words) / max(1, len(words))
    if density >= STOP_HIGH:
        return "good" if len(b.text) > LENGTH_HIGH else "near"
    return "near" if density >= STOP_LOW else "bad"


def second_pass(found: list[Block]) -> None:
    """Give undecided blocks the label of their nearest decided neighbours; in an article, of neighbours in it, good if there is none."""
    decided = [b.label in ("good", "bad") for b in found]
    n = len(found)
    starts = [0] * (n + 1)
    for i, b in enumerate(found):
        starts[i + 1] = starts[i] + len(b.text)
    inherit: list[str] = [""] * n

    def sweep(order, step: int) -> list[tuple[str, int]]:
        out, last = [("", 0)] * n, None
        for i in order:
            b = found[i]
            if last is not None and found[last].within == b.within:
                out[i] = (found[last].label, abs(starts[i] - starts[last + (step > 0)]))
            if decided[i] and not b.out:
                last = i
        return out

    before, after = sweep(range(n), 1), sweep(range(n - 1, -1, -1), -1)
    for i, b in enumerate(found):
        if decided[i]:
            continue
        (left, far_left), (right, far_right) = before[i], after[i]
        if b.label == "linked":
            inherit[i] = "good" if left == right == "good" else "bad"
        elif b.within:
            inherit[i] = "good" if "good" in (left, right) or not (left or right) else "bad"
        elif left == right:
            inherit[i] = left or ("good" if b.label == "near" else "bad")
        elif b.label == "near":
            inherit[i] = "good" if "good" in (left, right) else "bad"
        else:
            nearer = left if right == "" or left and far_left <= far_right else right
            inherit[i] = nearer if min(far_left if left else REACH, far_right if right else REACH) <= REACH else "bad"
    for b, label in zip(found, inherit, strict=True):
        b.label = label or b.label


def main_text(page: str | None) -> str:
    found = blocks(page or "")
    for b in found:
        b.label = first_pass(b)
    second_pass(found)
    return "\n".join(b.text for b in found if b.label == "good")


def extract(df: DataFrame, html: str = "html", text: str = "text") -> DataFrame:
    """Add the main text of every page; a column of that name is replaced."""
    kept = [f for f in df.schema.fields if f.name != text]
    schema = T.StructType([*kept, T.StructField(text, T.StringType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = pa.array([main_text(x) for x in batch.column(html).to_pylist()], pa.string())
            yield pa.RecordBatch.from_arrays([*(batch.column(f.name) for f in kept), texts], names=[*(f.name for f in kept), text])

    return df.mapInArrow(tidy(run), schema)
