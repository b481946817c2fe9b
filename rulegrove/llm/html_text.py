"""Visible text and stated facts of an HTML page, in one pass over any input: no markup is an error, none takes more than linear time."""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from html import unescape

# Elements whose text is not shown, elements that start a new line, and elements whose content is not markup.
HIDDEN = frozenset(("script", "style", "noscript", "template", "head", "svg"))
BREAKS = frozenset("p div br li ul ol tr table h1 h2 h3 h4 h5 h6 article section nav header footer blockquote pre main aside".split())
RAW = {name: re.compile(rf"</{name}(?=[\s/>])", re.IGNORECASE) for name in ("script", "style", "title", "textarea")}
TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*+)((?:[^=>]++|=\s*+(?:\"[^\"]*+\"|'[^']*+'|(?![\"'])[^\s>]*+))*+)>")
ATTRIBUTE = re.compile(r"([^\s/=>]++)(?:\s*+=\s*+(?:\"([^\"]*+)\"|'([^']*+)'|([^\s>]*+)))?")
WANTED = frozenset(("html", "meta", "a"))
SPACE = re.compile(r"[ \t\r\f\v]+")


@dataclass
class Page:
    out: list[str] = field(default_factory=list)
    title: str = ""
    lang: str = ""
    links: int = 0
    meta: dict[str, str] = field(default_factory=dict)

    def text(self) -> str:
        lines = (SPACE.sub(" ", x).strip() for x in "".join(self.out).split("\n"))
        return "\n".join(x for x in lines if x)

    def see(self, tag: str, attributes: str) -> None:
        known = {k.lower(): unescape(a or b or c) for k, a, b, c in reversed(ATTRIBUTE.findall(attributes))}
        if tag == "html":
            self.lang = known.get("lang", self.lang)
        elif tag == "meta" and known.get("name"):
            self.meta[known["name"].lower()] = known.get("content", "")
        elif tag == "a" and known.get("href"):
            self.links += 1


def read_page(html: str) -> Page:
    """A tag that the page's end cuts off, and a comment without an end, take all the rest, as in browsers."""
    page, hidden, at = Page(), [], 0
    n_open = dict.fromkeys(HIDDEN, 0)
    while at < len(html):
        lt = html.find("<", at)
        if not hidden and lt != at:
            page.out.append(unescape(html[at : lt if lt >= 0 else len(html)]))
        if lt < 0:
            break
        after = html[lt + 1 : lt + 2]
        if after in ("!", "?"):
            end, size = (html.find("-->", lt + 4), 3) if html.startswith("<!--", lt) else (html.find(">", lt + 2), 1)
            if end < 0:
                break
            at = end + size
            continue
        if not (after.isascii() and after.isalpha()) and not (after == "/" and (name := html[lt + 2 : lt + 3]).isascii() and name.isalpha()):
            if not hidden:
                page.out.append("<")
            at = lt + 1
            continue
        if (m := TAG.match(html, lt)) is None:
            break
        closing, tag, at = bool(m[1]), m[2].lower(), m.end()
        if tag in BREAKS:
            page.out.append("\n")
        if closing:
            while n_open.get(tag):
                n_open[last := hidden.pop()] -= 1
                if last == tag:
                    break
            continue
        if tag in WANTED:
            page.see(tag, m[3])
        if tag == "body" and n_open["head"]:
            hidden, n_open["head"] = [h for h in hidden if h != "head"], 0
        if tag in RAW:
            end = RAW[tag].search(html, at)
            stop = end.start() if end else len(html)
            if tag == "title":
                page.title += " " + unescape(html[at:stop])
            elif tag == "textarea" and not hidden:
                page.out.append(unescape(html[at:stop]))
            at = stop
        if tag in HIDDEN:
            hidden.append(tag)
            n_open[tag] += 1
    return page
