"""HTML to a sequence of text blocks, each with a tag-path vector, hashed words and shape measures.

The scanner is tolerant: tags may be left open or cut off, quotes unbalanced, references unfinished. A block ends wherever an
element that is not inline starts or ends; <br> is white space. Scripts, styles and other raw elements never become text."""

from __future__ import annotations

import html as entities
import re
import zlib
from collections import Counter
from dataclasses import dataclass
from functools import lru_cache

import numpy as np

INLINE = frozenset(
    "a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd mark nobr q s samp small span strike strong sub sup time tt u var wbr "
    "math mi mn mo ms mtext mrow msup msub msubsup msqrt mroot mfrac mover munder munderover mstyle mspace semantics svg g path text tspan".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template iframe textarea title object noframes xmp".split())
#: An opening tag of the key closes an open element of the values first.
CLOSES = {
    "li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",),
}
#: Elements that such a closing does not reach beyond.
FENCES = frozenset("table ul ol dl div article section main body td th aside nav header footer form blockquote".split())

PATH, WORDS, SHAPES = 96, 32, 14
DECAY = 0.85
WIDTH = PATH + WORDS + SHAPES

_RAW_END = {t: re.compile(rf"</{t}(?=[\s/>])", re.I) for t in RAW}
_NAMES = re.compile(r"""\b(class|id|role|itemprop|aria-label)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
_SPLIT = re.compile(r"[^a-z]+|(?<=[a-z])(?=[A-Z])")


@dataclass
class Block:
    text: str
    path: np.ndarray
    linked: int
    heading: bool


@lru_cache(maxsize=50_000)
def _own(tag: str, attributes: str) -> np.ndarray:
    """The hashed name of a tag and the words of its class, id and role."""
    v = np.zeros(PATH, dtype=np.float32)
    v[zlib.crc32(tag.encode()) % (PATH // 3)] += 1
    for m in _NAMES.finditer(attributes):
        for word in _SPLIT.split((m[2] or m[3] or m[4] or "").replace("_", "-")):
            if len(word) > 1:
                v[PATH // 3 + zlib.crc32(word.lower().rstrip("s").encode()) % (PATH - PATH // 3)] += 1
    return v


#: The rest of a tag up to its >: bare characters and quoted values in one linear pass, without going back. A quote closes a value
#: only where the tag, or another attribute, goes on behind it.
_TAG_REST = re.compile(r"""(?:[^>=]++|=\s*+"[^"]*+"(?=[\s/>])|=\s*+'[^']*+'(?=[\s/>])|=(?!\s*+["']))*+>""")


def _tag_end(html: str, start: int) -> int:
    """The place of the > that ends the tag. One inside a quoted value, however long, is text; where a quote never closes, the first >
    ends the tag. -1 at the end of the page."""
    found = _TAG_REST.match(html, start)
    return found.end() - 1 if found else html.find(">", start)


def blocks(html: str) -> list[Block]:
    """The text blocks of a page, in order."""
    out: list[Block] = []
    stack: list[tuple[str, np.ndarray]] = []
    empty = np.zeros(PATH, dtype=np.float32)
    parts: list[str] = []
    linked, links, at, n = 0, 0, 0, len(html)
    opened: Counter[str] = Counter()

    def flush() -> None:
        nonlocal parts, linked
        if parts:
            text = " ".join(entities.unescape("".join(parts)).split())
            if text:
                path = stack[-1][1] if stack else empty
                out.append(Block(text, path, min(linked, len(text)), any(t[0] == "h" and t[1:].isdigit() for t, _ in stack[-3:])))
            parts, linked = [], 0

    def close(names: tuple[str, ...], fences: frozenset[str]) -> None:
        nonlocal links
        if not any(opened[t] for t in names):
            return
        for k in range(len(stack) - 1, -1, -1):
            if stack[k][0] in names:
                links -= sum(t == "a" for t, _ in stack[k:])
                opened.subtract(t for t, _ in stack[k:])
                del stack[k:]
                return
            if stack[k][0] in fences:
                return

    while at < n:
        lt = html.find("<", at)
        if lt < 0:
            lt = n
        if lt > at:
            parts.append(html[at:lt])
            if links:
                linked += lt - at
        if lt == n:
            break
        following = html[lt + 1 : lt + 3]
        if html.startswith("<!--", lt):
            end = html.find("-->", lt + 4)
            at = n if end < 0 else end + 3
            continue
        if following[:1] in ("!", "?"):
            end = html.find(">", lt)
            at = n if end < 0 else end + 1
            continue
        name_at = lt + 2 if following[:1] == "/" else lt + 1
        if not (html[name_at : name_at + 1].isascii() and html[name_at : name_at + 1].isalpha()):
            if name_at + 1 >= n and following[:1] in ("/", ""):
                break  # a tag that the end of the page cuts off
            parts.append("<")
            at = lt + 1
            continue
        end = _tag_end(html, name_at)
        if end < 0:
            break
        tag = re.match(r"[^\s/>]+", html[name_at : end + 1])[0].lower()
        at = end + 1
        if name_at == lt + 2:
            if tag not in INLINE:
                flush()
            close((tag,), frozenset() if tag not in INLINE else FENCES)
            continue
        if tag == "br":
            parts.append(" ")
            continue
        if tag not in INLINE:
            flush()
            if tag in CLOSES:
                close(CLOSES[tag], FENCES - {"td", "th"} if tag == "tr" else FENCES)
            elif tag not in VOID and tag not in RAW:
                close(("p",), FENCES)
        if tag in RAW:
            if not html.endswith("/>", 0, at):
                found = _RAW_END[tag].search(html, at)
                stop = -1 if found is None else html.find(">", found.end())
                at = n if stop < 0 else stop + 1
            continue
        if tag in VOID:
            continue
        attributes = html[name_at + len(tag) : end]
        above = stack[-1][1] if stack else empty
        # Long attributes are read whole, but not remembered.
        own = _own(tag, attributes) if len(attributes) < 500 else _own.__wrapped__(tag, attributes)
        stack.append((tag, np.minimum(DECAY * above + own, 3)))
        opened[tag] += 1
        links += tag == "a"
    flush()
    return out


def vectors(found: list[Block]) -> np.ndarray:
    """One row of WIDTH numbers for each block: tag path, hashed words, shape."""
    x = np.zeros((len(found), WIDTH), dtype=np.float32)
    for i, b in enumerate(found):
        raw = b.text.encode()
        words = raw.split(b" ")
        n, m = len(b.text), len(words)
        x[i, :PATH] = b.path
        at = [h % WORDS for h in map(zlib.crc32, words)]
        x[i, PATH : PATH + WORDS] = np.bincount(at, minlength=WORDS) / np.sqrt(m) * 0.3
        stops = b.text.count(".") + b.text.count(",")
        x[i, PATH + WORDS :] = (
            np.log1p(n) / 4, np.log1p(m) / 3, b.linked / n, m > 15, m < 4, min(1.0, stops / m * 4), b.text[-1] in ".!?:;\"'”»", b.text[0].isupper(),
            (len(raw) - len(raw.translate(None, b"0123456789"))) / n, b.heading, i / max(1, len(found) - 1), i == 0, b.text[0] == "©", n / m / 10,
        )
    return x
