"""A page's leaf blocks: text runs between block-level tags, with the tags and names above them.

Tags are read by the standard's rules for attributes, and what is open is counted as it comes and goes, so the work
follows the page's length whatever it holds: quotes that never close, tags that never end, elements nested thousands deep.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

#: Fixed lists of the HTML standard: elements without content, with raw text, and inline ones (all others part blocks).
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template iframe textarea xmp noembed noframes".split())
INLINE = frozenset(
    "a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split()
)
#: What an opening tag closes if it stands open: paragraphs end at blocks, items at their like.
CLOSES = {
    "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"},
    "option": {"option"}, "thead": {"tr", "td", "th"}, "tbody": {"tr", "td", "th", "thead"}, "tfoot": {"tr", "td", "th", "tbody"},
}
#: Where that search upwards ends.
SCOPE = frozenset("ul ol dl table article section div nav aside main header footer form body html".split())

#: What starts with "<" and is markup: a tag's name, or the start of something to skip.
OPENS = re.compile(r"<(?:(!--)|([!?])|(/?)([a-zA-Z][^\s/>]*+)|(/))")
COMMENT_END = re.compile(r"--!?>")
PIECE = re.compile(r"[a-z]+")
NAMING = frozenset({"class", "id", "role"})


@dataclass(slots=True)
class Tag:
    """close: whether an end tag; names: words of its class, id and role; empty: whether it closes itself."""

    name: str
    close: bool = False
    names: tuple[str, ...] = ()
    empty: bool = False


class Path:
    """An open block-level element: the one above it, and the tags and names that stand here first on the way down."""

    __slots__ = ("above", "depth", "new", "tag", "within")

    def __init__(self, tag: str, above: Path | None, new: tuple[str, ...]):
        self.tag, self.above, self.new = tag, above, new
        self.depth = above.depth + 1 if above else 1
        self.within = tag in ("article", "main") or bool(above and above.within)


@dataclass
class Block:
    text: str
    path: Path | None
    linked: int

    def features(self) -> list[str]:
        """Tags ("t:") and names ("n:") above the block, each once."""
        out, at = [], self.path
        while at:
            out += at.new
            at = at.above
        return out


def markup(page: str) -> Iterator[str | Tag]:
    """Text runs (with character references) and tags, in page order. A tag that the page ends in is none."""
    at, n = 0, len(page)
    search = OPENS.search
    while at < n:
        found = search(page, at)
        if not found:
            yield page[at:]
            return
        if found.start() > at:
            yield page[at : found.start()]
        at = found.end()
        if found[1]:  # comment
            if page.startswith((">", "->"), at):
                at = page.index(">", at) + 1
                continue
            end = COMMENT_END.search(page, at)
            at = end.end() if end else n
        elif found[2] or found[5]:  # declaration, or an end tag without a name
            end = page.find(">", at)
            at = end + 1 if end >= 0 else n
        else:
            tag = Tag(found[4].lower(), bool(found[3]))
            names: list[str] = []
            while True:
                part = attribute(page, at)
                if part is None:
                    return
                name, value, stop = part
                if name is None:
                    tag.empty = page[at:stop].rstrip(">").endswith("/")
                    at = stop
                    break
                at = stop
                if value and name.lower() in NAMING:
                    names += PIECE.findall(value.lower())
            tag.names = tuple(names)
            yield tag
            if tag.name in RAW | {"title", "select"} and not tag.close:
                end = raw_end(tag.name).search(page, at)
                at = end.start() if end else n


def attribute(page: str, at: int) -> tuple[str | None, str, int] | None:
    """Name, value and end of the attribute from here; no name: the tag's end; None: the page ends before the tag does."""
    found = SPACES.match(page, at)
    at = found.end()
    if at >= len(page):
        return None
    if page[at] == ">":
        return None, "", at + 1
    found = NAME.match(page, at)
    name, at = found[0], found.end()
    found = EQUALS.match(page, at)
    if not found:
        return name, "", at
    at = found.end()
    if at >= len(page):
        return None
    if page[at] in "\"'":
        end = page.find(page[at], at + 1)
        return None if end < 0 else (name, page[at + 1 : end], end + 1)
    found = BARE.match(page, at)
    return name, found[0], found.end()


#: Between attributes; an attribute's name; what leads to its value; a value without quotes.
SPACES, NAME, EQUALS, BARE = re.compile(r"[\s/]*+"), re.compile(r"=?[^\s/>=]*+"), re.compile(r"\s*+=\s*+"), re.compile(r"[^\s>]*+")
_ends: dict[str, re.Pattern] = {}


def raw_end(tag: str) -> re.Pattern:
    if tag not in _ends:
        _ends[tag] = re.compile(rf"</{tag}(?=[\s/>])", re.I)
    return _ends[tag]


def leaf_blocks(page: str | None) -> list[Block]:
    """Blocks in page order; each one's white space runs are one space, character references are decoded, and blocks
    without text are left out. Scripts, styles, forms' raw text, comments and the head hold no blocks. Tags that were
    never closed or opened are mended as browsers do; a tag or quote that never ends takes the rest of the page."""
    out: list[Block] = []
    stack: list[tuple[str, Path | None, tuple[str, ...]]] = []  # tag, its path or the one above it, names
    open_tags, open_names = Counter(), Counter()
    scopes: list[Counter] = [Counter()]
    seen: set[str] = set()
    pieces: list[str] = []
    linked = 0

    def path() -> Path | None:
        return stack[-1][1] if stack else None

    def flush() -> None:
        nonlocal linked
        if pieces:
            text = " ".join("".join(pieces).split())
            if text and not open_tags["head"]:
                out.append(Block(text, path(), linked))
            pieces.clear()
        linked = 0

    def push(tag: Tag) -> None:
        above, inline = path(), tag.name in INLINE
        own = above
        if not inline:
            new = [f"t:{tag.name}"] if not open_tags[tag.name] else []
            new += [f"n:{x}" for x in dict.fromkeys(tag.names) if not open_names[x]]
            own = Path(tag.name, above, tuple(new))
        names = () if inline else tag.names
        stack.append((tag.name, own, names))
        open_tags[tag.name] += 1
        open_names.update(names)
        if tag.name in SCOPE:
            scopes.append(Counter())
        else:
            scopes[-1][tag.name] += 1

    def pop() -> str:
        name, _, names = stack.pop()
        open_tags[name] -= 1
        open_names.subtract(names)
        if name in SCOPE:
            scopes.pop()
        else:
            scopes[-1][name] -= 1
        return name

    for part in markup(page or ""):
        if isinstance(part, str):
            said = html.unescape(part)
            pieces.append(said)
            if open_tags["a"]:
                linked += len(said.strip())
            continue
        name = part.name
        if part.close:
            if name == "br" or (name == "p" and not open_tags["p"]):
                pieces.append(" ")
            elif open_tags[name]:
                if name not in INLINE:
                    flush()
                while pop() != name:
                    pass
            continue
        if name in RAW or name in ("title", "select"):
            if name not in INLINE:
                pieces.append(" ")
            continue
        if name == "br":
            pieces.append(" ")
            continue
        if name in INLINE:
            if name not in VOID and not part.empty:
                push(part)
            continue
        flush()
        if name in ("html", "head", "body"):
            if name in seen:  # a second one changes nothing
                continue
            seen.add(name)
            while name == "body" and stack and stack[-1][0] != "html":
                pop()
        closes = CLOSES.get(name, frozenset()) | {"p"}
        while any(scopes[-1][c] for c in closes):
            pop()
        if name not in VOID:
            push(part)
    flush()
    return out
