"""A tolerant HTML tree for main-text extraction, and the rules for what isn't main text.

Elements are plain tuples in arrays, made in one pass of a regular expression over the
markup. Missing end tags are implied for paragraphs, list items, cells and options;
wrong nesting closes what is open inside; what no rule covers is kept as text.
"""

from __future__ import annotations

import html as entities
import re
from functools import lru_cache

import xxhash

# Element names of the HTML standard, by kind.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre search section select summary table tbody td tfoot th thead title tr ul".split()
)
CLOSES_P = BLOCK - frozenset("caption dd dt body head html legend li optgroup option select summary tbody td tfoot th thead title tr".split())
IMPLIED = {"li": ("li",), "dd": ("dd", "dt"), "dt": ("dd", "dt"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "tbody": ("tbody", "thead", "tr", "td", "th"), "tfoot": ("tbody", "thead", "tr", "td", "th")}
SCOPE = {"li": ("ul", "ol", "menu"), "dd": ("dl",), "dt": ("dl",), "tr": ("table",), "td": ("table",), "th": ("table",), "tbody": ("table",), "tfoot": ("table",), "option": ("select",)}

# What isn't main text, by element, role and word in class or id.
DROPPED = frozenset("head script style noscript template nav footer aside form dialog menu search iframe object embed audio video canvas svg math select button input textarea label fieldset datalist noembed noframes applet map".split())
DROPPED_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alertdialog alert menu menubar toolbar tablist status tooltip".split())
DROPPED_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertisements advertising adsense adslot adbox adbanner banner sponsor sponsored sponsors promo promoted promotion promotions "
    "nav navbar navigation menu menus breadcrumb breadcrumbs pagination pager toolbar topbar navlinks "
    "footer foot sidebar sidebars aside rail widget widgets masthead "
    "cookie cookies consent gdpr notice notices notification notifications alert alerts popup modal overlay toast newsletter subscribe subscription signup login signin paywall "
    "comment comments commentlist disqus respond replies reply discussion responses "
    "related recommended recommendations trending share sharing social sharebar skip skiplink search searchbox form".split()
)
UNSEEN = frozenset("script style template noscript head".split())
CONTENT_WORDS = frozenset("article articlebody post postbody postcontent entry entrycontent content maincontent story storybody main".split())

#: A tag, comment or declaration. Quotes count only behind an equals sign, as the standard has it, and nothing is
#: tried twice: searched up to the last ">" of a page, every tag that begins also ends, so the time is linear.
_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>\"'=/]++|=\s*+(?:\"[^\"]*+\"|'[^']*+')?+|[\"']|/(?!>))*+)(/?)>|<[!?][^>]*+>", re.S)
_ATTRIBUTE = re.compile(r"(class|id|role|hidden|aria-hidden|style|itemprop)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?(?=\s|$)", re.I)
_WORDS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|[0-9]+")
_HIDDEN_STYLE = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden", re.I)


def _attributes(raw: str) -> dict[str, str]:
    if not raw or raw.isspace():
        return {}
    return {m[1].lower(): entities.unescape(m[2] or m[3] or m[4] or "") for m in _ATTRIBUTE.finditer(raw)}


@lru_cache
def _raw_end(tag: str) -> re.Pattern:
    return re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*+>", re.I)


def name_words(attributes: dict[str, str]) -> set[str]:
    return {w.lower() for key in ("class", "id") for w in _WORDS.findall(attributes.get(key, ""))}


class Page:
    """Elements and text runs of a page, in page order.

    tag, parent, own: by element; own is "drop", "content" or "". runs: (element, text)
    with text None where a block begins or ends.
    """

    def __init__(self, source: str):
        self.tag, self.parent, self.own, self.names = ["#root"], [-1], [""], [""]
        self.runs: list[tuple[int, str | None]] = []
        self._parse(source)

    def _open(self, tag: str, raw: str, parent: int) -> int:
        found = _attributes(raw)
        own = ""
        if tag in DROPPED or found.get("role", "").lower() in DROPPED_ROLES or "hidden" in found or found.get("aria-hidden", "").lower() == "true" or _HIDDEN_STYLE.search(found.get("style", "")):
            own = "drop"
        elif found:
            words = name_words(found)
            if tag not in ("html", "body", "main") and words & DROPPED_WORDS and not words & CONTENT_WORDS - {"content"}:
                own = "drop"
            elif words & CONTENT_WORDS or found.get("itemprop", "").lower() == "articlebody":
                own = "content"
            if tag == "article" and words & {"comment", "comments", "reply", "teaser", "related"}:
                own = "drop"
        if found.get("role", "").lower() in ("main", "article"):
            own = "content"
        self.tag.append(tag)
        self.parent.append(parent)
        self.own.append(own)
        self.names.append(f"{found.get('class', '')}|{found.get('id', '')}" if found else "")
        return len(self.tag) - 1

    def _parse(self, source: str) -> None:
        stack, runs, at = [0], self.runs, 0
        # Where in the stack each tag, and any block, is open.
        self.depths: dict[str, list[int]] = {}
        self.blocks: list[int] = []
        position, end, last = 0, len(source), source.rfind(">") + 1
        while position < last:
            m = _TAG.search(source, position, last)
            if m is None:
                break
            if m.start() > at:
                runs.append((stack[-1], source[at : m.start()]))
            at = position = m.end()
            tag = (m[2] or "").lower()
            if not tag:
                if m[0].startswith("<!--") and not m[0].endswith("-->"):
                    at = end  # a comment that never ends takes the rest
                    break
                continue
            if m[1]:
                self._close(stack, tag)
                continue
            if tag in CLOSES_P:
                self._imply(stack, ("p",), ("table", "td", "th", "button", "caption"))
            if tag in IMPLIED:
                self._imply(stack, IMPLIED[tag], SCOPE[tag])
            if tag == "br":
                runs.append((stack[-1], "\n"))
                continue
            if tag in BLOCK:
                runs.append((stack[-1], None))
            node = self._open(tag, m[3], stack[-1])
            if tag in VOID or (m[4] and tag not in BLOCK and tag not in RAW):
                continue
            if tag in RAW:
                close = _raw_end(tag).search(source, at)
                stop, after = (close.start(), close.end()) if close else (end, end)
                if stop > at:
                    runs.append((node, source[at:stop]))
                at = position = after
                continue
            self.depths.setdefault(tag, []).append(len(stack))
            if tag in BLOCK:
                self.blocks.append(len(stack))
            stack.append(node)
        if at < end:
            runs.append((stack[-1], source[at:]))

    def _depth(self, tags: tuple[str, ...]) -> int:
        """Where in the stack the innermost open element of these tags is; 0 if none is open."""
        return max((d[-1] for t in tags if (d := self.depths.get(t))), default=0)

    def _cut(self, stack: list[int], depth: int) -> None:
        """Close what is open from this depth on."""
        while len(stack) > depth:
            tag = self.tag[stack.pop()]
            self.depths[tag].pop()
            if tag in BLOCK:
                self.blocks.pop()

    def _imply(self, stack: list[int], closed: tuple[str, ...], scope: tuple[str, ...]) -> None:
        depth = self._depth(closed)
        if depth > self._depth(scope):
            self.runs.append((stack[depth], None))
            self._cut(stack, depth)

    def _close(self, stack: list[int], tag: str) -> None:
        depth = self._depth((tag,))
        # An inline end tag doesn't close the block around it.
        if depth and (tag in BLOCK or not self.blocks or self.blocks[-1] < depth):
            if tag in BLOCK:
                self.runs.append((stack[depth], None))
            self._cut(stack, depth)
        elif tag == "p":
            self.runs.append((stack[-1], None))

    def analysed(self, gone: list[bool] | None = None) -> tuple[list[bool], int, bool]:
        """(dropped by element, the root of the main text, whether the page marks it), of what isn't gone already."""
        n = len(self.tag)
        gone = gone or [False] * n
        headings = [False] * n
        for i in range(n - 1, 0, -1):
            if self.tag[i] in ("h1", "h2") or headings[i]:
                headings[self.parent[i]] = True
        inside = [False] * n
        dropped = [False] * n
        for i in range(1, n):
            up = self.parent[i]
            marks = self.tag[i] in ("article", "main") or self.own[i] == "content"
            inside[i] = inside[up] or marks and self.tag[i] not in ("html", "body")
            drop = self.own[i] == "drop"
            if self.tag[i] == "header":  # a page's header goes, an article's with its heading stays
                drop = drop or not (inside[up] and headings[i])
            dropped[i] = dropped[up] or drop or gone[i]
        size = [0] * n
        for i, text in self.runs:
            if text is not None and not dropped[i]:
                size[i] += len(text)
        total = size[:]
        for i in range(n - 1, 0, -1):
            total[self.parent[i]] += total[i]
        for wanted in ("article", "main", "content"):
            found = [i for i in range(1, n) if not dropped[i] and total[i] and (self.own[i] == "content" if wanted == "content" else self.tag[i] == wanted)]
            if found:
                return dropped, max(found, key=lambda i: (total[i], -i)), True
        return dropped, 0, False

    def subtree_hashes(self) -> list[int]:
        """A signed 64-bit hash for each element's tag, names and whole content, scripts and styles aside; 0 where it has no text."""
        n = len(self.tag)
        inside: list[list[bytes]] = [[] for _ in range(n)]
        has = [False] * n
        for i, text in self.runs:
            if text and self.tag[i] not in UNSEEN:
                words = " ".join(text.split())
                if words:
                    has[i] = True
                    inside[i].append(words.encode("utf-8", "surrogatepass"))
        out = [0] * n
        for i in range(n - 1, -1, -1):  # children have larger numbers
            if has[i]:
                digest = xxhash.xxh64_digest(b"\0".join([self.tag[i].encode("utf-8", "surrogatepass"), self.names[i].encode("utf-8", "surrogatepass"), *inside[i]]))
                out[i] = int.from_bytes(digest, "little", signed=True) or 1
                if i:
                    has[self.parent[i]] = True
                    inside[self.parent[i]].append(digest)
        return out

    def recurring(self, hashes: list[int], templates: set[int]) -> list[bool]:
        """Elements that are a template's, or inside one."""
        out = [False] * len(self.tag)
        for i in range(1, len(out)):
            out[i] = out[self.parent[i]] or hashes[i] in templates
        return out

    def within(self, root: int) -> list[bool]:
        out = [False] * len(self.tag)
        out[root] = True
        for i in range(root + 1, len(self.tag)):
            out[i] = out[self.parent[i]]
        return out

    def text(self, root: int, dropped: list[bool]) -> str:
        """Blocks under root, each with its white space made one space, joined by a space."""
        keep = self.within(root)
        blocks, held = [], []
        for i, text in self.runs:
            if text is None:
                if held:
                    blocks.append("".join(held))
                    held = []
            elif keep[i] and not dropped[i]:
                held.append(text)
        if held:
            blocks.append("".join(held))
        clean = (" ".join(entities.unescape(b).split()) for b in blocks)
        return " ".join(b for b in clean if b)
