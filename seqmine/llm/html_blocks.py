"""Blocks of a raw web page: text in page order with what the markup says about it.

A forgiving tokenizer: unclosed and crossed tags, truncated pages, raw-text elements and comments are read as
browsers do. A block is the text between block-level tags; inline tags vanish and <br> is white space."""

from __future__ import annotations

import html
import re
from typing import NamedTuple

# Element kinds.
RAW = frozenset("script style noscript template textarea select iframe object svg canvas title option button".split())
BOILERPLATE = frozenset("nav footer aside form dialog menu".split())
CONTENT = frozenset(("article", "main"))
CONTAINERS = frozenset("html head body div section article main nav header footer aside form ul ol dl table tbody thead tfoot figure blockquote details dialog menu fieldset center".split())
LEAVES = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd tr pre hr address figcaption caption legend summary".split())
SPACED = frozenset(("br", "td", "th", "wbr"))
_KIND = re.compile(
    r"""(?:^|[\s_-])(?:ads?|advert\w*|sponsor\w*|promo\w*|banner|menu|nav\w*|breadcrumbs?|side-?bar|footer|masthead|site-header|page-header|cookies?|consent|gdpr|notices?|alert|popup|modal|newsletter|subscribe|signup|share|sharing|social|related|recommend\w*|comments?|respond|repl(?:y|ies)|disqus|widget|pagination|pager|toolbar|login|search)(?:$|[\s_-])""",
    re.I,
)
_ROLE = re.compile(r"""(?:^|\s)role\s*=\s*["']?(?:navigation|banner|contentinfo|complementary|search|form|alert|dialog)\b""", re.I)
_MAIN = re.compile(r"""(?:^|\s)(?:role\s*=\s*["']?main\b|itemprop\s*=\s*["']?articleBody\b)""", re.I)
_NAMED = re.compile(r"""(?:^|\s)(?:class|id)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.I)
_HIDDEN = re.compile(r"""(?:^|\s)(?:hidden(?:\s|=|$)|style\s*=\s*["'][^"']*display\s*:\s*none)""", re.I)
_MARK = re.compile(r"""<(?:!--(?:.*?--!?>|.*\Z)|(/?)([a-zA-Z][^\s/>]*)((?:\s++|/|[^\s"'>/=]++|=\s*+"[^"]*"|=\s*+'[^']*'|=)*+)>|(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)|[!?/][^>]*(?:>|\Z))""", re.S)
_SPACE = re.compile(r"\s+")


class Block(NamedTuple):
    text: str
    dropped: bool  # inside a menu, footer, advert, comment, ...
    content: bool  # inside an article or main element


def _unwanted(tag: str, attributes: str) -> bool:
    if tag in BOILERPLATE:
        return True
    if not attributes or tag in ("html", "body"):
        return False
    if _ROLE.search(attributes) or _HIDDEN.search(attributes):
        return True
    return any(_KIND.search(next((g for g in m if g), "")) for m in _NAMED.findall(attributes))


def blocks(page: str) -> list[Block]:
    out: list[Block] = []
    stack: list[tuple[str, bool, bool]] = [("", False, False)]
    parts: list[str] = []
    leaf_dropped, at, n = False, 0, len(page)

    def flush():
        if parts:
            text = _SPACE.sub(" ", html.unescape("".join(parts))).strip()
            parts.clear()
            if text:
                out.append(Block(text, stack[-1][1] or leaf_dropped, stack[-1][2]))

    while at < n:
        m = _MARK.search(page, at)
        if m is None:
            parts.append(page[at:])
            break
        if m.start() > at:
            parts.append(page[at : m.start()])
        at = m.end()
        tag = m[2] or m[5]
        if tag is None:
            continue
        tag, closing = tag.lower(), bool(m[1] or m[4])
        if tag in CONTAINERS:
            flush()
            leaf_dropped = False
            if not closing:
                attributes = m[3] or m[6] or ""
                _, dropped, content = stack[-1]
                inside = content or tag in CONTENT or bool(attributes and _MAIN.search(attributes))
                dropped = dropped or _unwanted(tag, attributes) or tag == "head" or (tag == "header" and not content)
                stack.append((tag, dropped, inside))
            else:
                for k in range(len(stack) - 1, 0, -1):
                    if stack[k][0] == tag:
                        del stack[k:]
                        break
        elif tag in LEAVES:
            flush()
            leaf_dropped = not closing and _unwanted(tag, m[3] or m[6] or "")
        elif tag in SPACED:
            parts.append(" ")
        elif tag in RAW and not closing and not (m[3] or "").endswith("/"):
            end = re.compile(rf"</{re.escape(tag)}[\s/>]", re.I).search(page, at)
            if end is None:
                if tag in ("script", "style", "title", "textarea", "noscript", "template", "iframe"):
                    break
                continue
            close = page.find(">", end.start())
            at = n if close < 0 else close + 1
    flush()
    return out
