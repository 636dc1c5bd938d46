"""Main-text extraction from web pages by a linear-chain conditional random field.

A page is cut into leaf blocks: runs of text between the edges of block-level elements, with inline mark-up (and line
breaks) removed.  Each block is described by its ancestors' tags, by words in their class, id and role attributes, and by
its text (length, links, punctuation and the like); the chain's two labels are "main" and "other".  The model is trained
on labelled pages - by default a fixed number of generated ones in several layouts, see ``labelled_pages`` - and pages
are decoded by Viterbi.

Text rules: character references are decoded once; white space inside a block becomes one space; blocks of label "main"
are joined by one line feed in page order.  Scripts, styles, titles, templates, comments and other elements whose
content is not shown have no blocks.

Edge cases: a null or empty page gives an empty text; unclosed elements end with the page, and a head ends at the first
thing that it can't hold; stray end tags are ignored; a page without mark-up is one block of main text; repeated rows are extracted alike; very long pages are parsed in one pass, with memory
in proportion to the page.
"""

from __future__ import annotations

import html
import math
import random
import re
from functools import lru_cache

from pyspark.sql import DataFrame

from urank.llm.common import fields, map_rows, pick

OTHER, MAIN = 0, 1
#: Element names.
HIDDEN = frozenset("script style title noscript template textarea select option iframe object svg math canvas audio video datalist head".split())
RAW = ("script", "style", "title", "textarea", "noscript", "iframe", "template", "svg")
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var br wbr img".split())
#: Elements that a head holds; any other, and any text, ends a head that is still open.
IN_HEAD = frozenset("base basefont bgsound link meta title noscript noframes style script template".split())
#: Elements that an opening block-level tag ends when they are still open.
ENDS_EARLY = frozenset(("p", "h1", "h2", "h3", "h4", "h5", "h6"))
ALONE = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("tr", "table"), "th": ("tr", "table")}

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)"
    r"|<svg(?=[\s/])(?:[^>\"'/]|/(?!>)|\"[^\"]*\"|'[^']*')*+/>"  # empty: it has no end tag
    r"|<(" + "|".join(RAW) + r")(?=[\s/>])[^>]*>.*?(?:</\1\s*>|\Z)"
    r"|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']+|\"[^\"]*\"|'[^']*')*+)>"
    r"|<[!?/a-zA-Z][^>]*>",
    re.S | re.I,
)
_ATTRIBUTE = re.compile(r"\b(class|id|role|aria-label|itemprop|hidden|style)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I)
#: Hints in attributes, by what they point to.  A hint matches a word of the attribute from its start.
HINTS = {
    "menu": "nav menu breadcrumb toolbar pagination pager tabs toc skip".split(),
    "head": "header masthead topbar banner logo branding".split(),
    "foot": "footer bottom copyright legal imprint colophon".split(),
    "side": "sidebar aside widget rail related recommended trending popular more tags tagcloud".split(),
    "note": "cookie consent notice gdpr alert popup modal overlay disclaimer warning message".split(),
    "advert": "ad ads advert adverts advertisement promo promotion sponsor sponsored banner commercial outbrain taboola".split(),
    "form": "form search login signup subscribe subscription newsletter register contact".split(),
    "reader": "comment comments reply replies discussion disqus feedback review reviews responses thread".split(),
    "share": "share sharing social follow facebook twitter".split(),
    "text": "article content post entry story body text main articlebody prose blog".split(),
}
_WORDS = re.compile(r"[a-z]+")


@lru_cache(maxsize=4096)
def _hints(attributes: str) -> tuple[str, ...]:
    found = set()
    for m in _ATTRIBUTE.finditer(attributes):
        value = (m[2] or m[3] or m[4] or "").lower()
        if m[1].lower() == "hidden" or m[1].lower() == "style" and re.search(r"display\s*:\s*none", value):
            found.add("unseen")
        if m[1].lower() == "style":
            continue
        for word in _WORDS.findall(value):
            for kind, words in HINTS.items():
                if word in words or (kind not in ("text", "advert") and any(len(w) > 4 and word.startswith(w) for w in words)):
                    found.add(kind)
    return tuple(sorted(found))


class Block:
    """A leaf block: its ancestors (name, hints), its text and what part of that is links."""

    __slots__ = ("path", "text", "linked", "bold")

    def __init__(self, path: tuple, text: str, linked: int, bold: int):
        self.path, self.text, self.linked, self.bold = path, text, linked, bold


def blocks(page: str | None) -> list[Block]:
    """The leaf blocks of a page, in page order."""
    page = page or ""
    found: list[Block] = []
    stack: list[tuple[str, tuple[str, ...]]] = []
    held: list[str] = []
    linked = bold = in_link = in_bold = hidden = 0

    def flush() -> None:
        nonlocal linked, bold
        if held:
            text = " ".join("".join(held).split())
            held.clear()
            if text:
                found.append(Block(tuple(stack), text, linked, bold))
        linked = bold = 0

    def close(to: int) -> None:
        nonlocal hidden
        for name, _ in stack[to:]:
            hidden -= name in HIDDEN
        del stack[to:]

    def add(raw: str) -> None:
        nonlocal linked, bold
        if raw and stack and stack[-1][0] == "head" and not raw.isspace():
            close(len(stack) - 1)
        if hidden or not raw:
            return
        text = html.unescape(raw) if "&" in raw else raw
        held.append(text)
        if in_link:
            linked += len(text.strip())
        if in_bold:
            bold += len(text.strip())

    at = 0
    for m in _TOKEN.finditer(page):
        add(page[at : m.start()])
        at = m.end()
        name = m[3]
        if name is None:
            continue
        name = name.lower()
        if stack and stack[-1][0] == "head" and not m[2] and name not in IN_HEAD:
            close(len(stack) - 1)
        if name in INLINE:
            if name == "a":
                in_link = 0 if m[2] else 1
            elif name in ("b", "strong"):
                in_bold = 0 if m[2] else 1
            elif name == "br" and held:
                held.append(" ")
            continue
        flush()
        in_link = in_bold = 0
        if m[2]:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == name:
                    close(k)
                    break
            continue
        if stack and stack[-1][0] in ENDS_EARLY:
            close(len(stack) - 1)
        elif name in ALONE:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == name or (name in ("dt", "dd") and stack[k][0] in ("dt", "dd")) or (name in ("td", "th") and stack[k][0] in ("td", "th")):
                    close(k)
                    break
                if stack[k][0] in ALONE[name]:
                    break
        if name in VOID or m[4].endswith("/"):
            continue
        stack.append((name, _hints(m[4]) if m[4].strip() else ()))
        hidden += name in HIDDEN
    add(page[at:])
    flush()
    return found


_ENDS = tuple(".!?…。:;\"”»)")
_LEGAL = re.compile(r"©|\(c\)|copyright|all rights|cookies?\b|subscribe|sign up|log ?in|newsletter|advertis", re.I)


def _size(n: int) -> int:
    return min(int(math.log2(n + 1)), 10)


@lru_cache(maxsize=65536)
def _path_features(path: tuple) -> tuple[str, ...]:
    out = set()
    for depth, (name, hints) in enumerate(reversed(path)):
        out.add(f"in:{name}")
        if depth == 0:
            out.add(f"parent:{name}")
        for h in hints:
            out.add(f"hint:{h}")
            if depth == 0:
                out.add(f"own:{h}")
    return tuple(sorted(out))


def features(found: list[Block]) -> list[list[str]]:
    """The features of every block of a page."""
    out = []
    total = len(found)
    for k, b in enumerate(found):
        n = b.text.count(" ") + 1
        share = b.linked / len(b.text)
        f = ["bias", f"words:{_size(n)}", f"links:{min(4, int(4 * share + 0.5))}", f"ends:{b.text.endswith(_ENDS)}", f"bold:{b.bold * 2 > len(b.text)}"]
        if n <= 40 and _LEGAL.search(b.text):
            f.append("legal")
        if k == 0 or k == total - 1:
            f.append("first" if k == 0 else "last")
        if k:
            f.append("same-path" if found[k - 1].path == b.path else f"parents:{found[k - 1].path[-1][0] if found[k - 1].path else ''}>{b.path[-1][0] if b.path else ''}")
        f.extend(_path_features(b.path))
        out.append(f)
    return out


class Chain:
    """Weights of the field: a pair for each feature, and one for each pair of neighbouring labels."""

    def __init__(self):
        self.weights: dict[str, list[float]] = {}
        self.steps = [[0.0, 0.0], [0.0, 0.0]]

    def scores(self, rows: list[list[str]]) -> list[tuple[float, float]]:
        get, none = self.weights.get, (0.0, 0.0)
        out = []
        for row in rows:
            a = b = 0.0
            for f in row:
                w = get(f, none)
                a += w[0]
                b += w[1]
            out.append((a, b))
        return out

    def decode(self, rows: list[list[str]]) -> list[int]:
        """The best label sequence, by Viterbi."""
        if not rows:
            return []
        (s00, s01), (s10, s11) = self.steps
        emitted = self.scores(rows)
        a, b = emitted[0]
        back = []
        for e0, e1 in emitted[1:]:
            from0, from1 = (0 if a + s00 >= b + s10 else 1), (0 if a + s01 >= b + s11 else 1)
            back.append((from0, from1))
            a, b = max(a + s00, b + s10) + e0, max(a + s01, b + s11) + e1
        label = int(b > a)
        labels = [label]
        for pair in reversed(back):
            label = pair[label]
            labels.append(label)
        return labels[::-1]

    def fit(self, pages: list[tuple[list[list[str]], list[int]]], rounds: int = 12, rate: float = 0.3, decay: float = 1e-4, seed: int = 5) -> Chain:
        """Ascend the conditional log-likelihood by stochastic gradients scaled per weight."""
        order, shuffle = list(range(len(pages))), random.Random(seed)
        squares: dict[object, list[float]] = {}

        def move(key: object, w: list[float], label: int, slope: float) -> None:
            s = squares.setdefault(key, [1e-2, 1e-2])
            slope -= decay * w[label]
            s[label] += slope * slope
            w[label] += rate * slope / math.sqrt(s[label])

        for _ in range(rounds):
            shuffle.shuffle(order)
            for i in order:
                rows, truth = pages[i]
                if not rows:
                    continue
                single, double = self._marginals(rows)
                for row, t, p in zip(rows, truth, single, strict=True):
                    if abs((t == MAIN) - p) > 1e-3:
                        for f in row:
                            w = self.weights.setdefault(f, [0.0, 0.0])
                            for label in (OTHER, MAIN):
                                move(f, w, label, (t == label) - (p if label == MAIN else 1 - p))
                seen = [[0, 0], [0, 0]]
                for x, y in zip(truth, truth[1:], strict=False):
                    seen[x][y] += 1
                for x in (0, 1):
                    for y in (0, 1):
                        move(("step", x), self.steps[x], y, seen[x][y] - double[x][y])
        return self

    def _marginals(self, rows: list[list[str]]) -> tuple[list[float], list[list[float]]]:
        """Probability of "main" for each block, and expected counts of label pairs, by forward and backward sums."""
        emitted = [tuple(map(math.exp, (min(a - max(a, b), 0.0), min(b - max(a, b), 0.0)))) for a, b in self.scores(rows)]
        step = [[math.exp(v) for v in r] for r in self.steps]
        ahead, scale = [emitted[0]], [1.0]
        for e in emitted[1:]:
            p = ahead[-1]
            now = [e[y] * (p[0] * step[0][y] + p[1] * step[1][y]) for y in (0, 1)]
            z = sum(now)
            ahead.append((now[0] / z, now[1] / z))
            scale.append(z)
        behind = [(1.0, 1.0)]
        for k in range(len(emitted) - 1, 0, -1):
            n, e = behind[-1], emitted[k]
            behind.append(tuple(sum(step[x][y] * e[y] * n[y] for y in (0, 1)) / scale[k] for x in (0, 1)))
        behind.reverse()
        single = [a[1] * b[1] / (a[0] * b[0] + a[1] * b[1]) for a, b in zip(ahead, behind, strict=True)]
        double = [[0.0, 0.0], [0.0, 0.0]]
        for k in range(1, len(emitted)):
            cell = [[ahead[k - 1][x] * step[x][y] * emitted[k][y] * behind[k][y] for y in (0, 1)] for x in (0, 1)]
            z = sum(map(sum, cell))
            for x in (0, 1):
                for y in (0, 1):
                    double[x][y] += cell[x][y] / z
        return single, double


#: Marks main text in generated pages; it is stripped before training.
_MARK = "\x02"
TRAINING_PAGES = 300
#: Part of the generated pages whose article stands in no telling element.
PLAIN_SHARE = 0.2


def labelled_pages(count: int = TRAINING_PAGES, seed: int = 11) -> list[str]:
    """Generated pages whose main blocks begin with a mark: several layouts, with and without telling attributes."""
    rnd = random.Random(seed)
    syllables = "ta re lo mi shen dor pa ki ven as ul tri sol ne gar".split()

    def word() -> str:
        return "".join(rnd.choice(syllables) for _ in range(rnd.randint(1, 4)))

    def words(low: int, high: int, end: str = "") -> str:
        text = " ".join(word() for _ in range(rnd.randint(low, high)))
        return text[:1].upper() + text[1:] + end

    def prose() -> str:
        made = " ".join(words(1, 24, rnd.choice("....?!")) for _ in range(rnd.choice((1, 1, 2, 3, 5, 8))))
        if rnd.random() < 0.15:
            made = made.replace(" ", f' <a href="/{word()}">{word()}</a> ', 1)
        if rnd.random() < 0.1:
            made = f"<em>{word()}</em> " + made
        return made if rnd.random() < 0.9 else words(1, 6)

    def links(n: int, wrap: str = "li") -> str:
        return "".join(f'<{wrap}><a href="/{word()}">{words(1, 3)}</a></{wrap}>' for _ in range(n))

    def attr(*names: str) -> str:
        return rnd.choice(("", f' class="{rnd.choice(names)}"', f' id="{rnd.choice(names)}"', f' class="{word()} {rnd.choice(names)}"'))

    def sure(*names: str) -> str:
        return rnd.choice((f' class="{rnd.choice(names)}"', f' id="{rnd.choice(names)}"', f' class="{rnd.choice(names)} {word()}"'))

    def main(plain: bool) -> str:
        out = [f"<h1>{_MARK}{words(2, 10)}</h1>"] if rnd.random() < 0.85 else []
        for _ in range(rnd.randint(1, 14)):
            kind = rnd.random()
            if kind < 0.06:
                out.append(f"<p><b>{_MARK}{prose()}<br>")
            elif kind < 0.8:
                out.append(f"<p>{_MARK}{prose()}</p>" if rnd.random() < 0.9 else f"<p>{_MARK}{prose()}")
            elif kind < 0.86:
                out.append(f"<h{(h := rnd.choice('234'))}>{_MARK}{words(1, 7)}</h{h}>")
            elif kind < 0.91:
                out.append("<ul>" + "".join(f"<li>{_MARK}{words(2, 14)}</li>" for _ in range(rnd.randint(2, 5))) + "</ul>")
            elif kind < 0.94:
                out.append(f"<blockquote><p>{_MARK}{prose()}</p></blockquote>")
            elif kind < 0.96:
                out.append("<table>" + "".join(f"<tr><td>{_MARK}{words(1, 3)}</td><td>{_MARK}{words(1, 3)}</td></tr>" for _ in range(2)) + "</table>")
            elif kind < 0.98:
                out.append(f"<pre>{_MARK}{words(3, 9)}</pre>")
            else:  # an advert between paragraphs
                out.append(f"<{(t := rnd.choice(('div', 'aside')))}{sure('ad', 'advert', 'promo', 'sponsored')}>{prose()}</{t}>")
        body, kind = "".join(out), rnd.random()
        if plain:  # no element tells where the article is
            return body
        if kind < 0.6:
            return f"<article{attr('post', 'entry')}>{body}</article>"
        if kind < 0.8:
            return f"<main><div{attr('content', 'text')}>{body}</div></main>"
        return f"<div{sure('content', 'article-body', 'post-content', 'entry-content', 'story', 'main')}>{body}</div>"

    def before() -> list[str]:
        head = rnd.choice((f"<header{attr('header', 'masthead')}><p>{words(1, 4)}</p><nav>{links(rnd.randint(2, 5), 'span')}</nav></header>", f"<div{sure('header', 'topbar')}>{words(1, 6)}</div>", f"<header><h2>{words(1, 5)}</h2><p>{prose()}</p></header>"))
        menu = rnd.choice((f"<nav{attr('nav', 'menu')}><ul>{links(rnd.randint(3, 9))}</ul></nav>", f"<ul{sure('menu', 'nav', 'breadcrumb')}>{links(rnd.randint(2, 8))}</ul>", f"<div{sure('menu', 'navbar')}>{links(rnd.randint(2, 6), 'div')}</div>", f"<nav>{words(1, 4)}</nav>"))
        note = f"<div{sure('cookie', 'notice', 'consent', 'alert', 'cookie-banner')}>{rnd.choice(('<p>' + prose() + '</p>', prose()))}<button>{word()}</button></div>"
        advert = f"<{(t := rnd.choice(('div', 'aside', 'section')))}{sure('ad', 'ads', 'advert', 'promo', 'sponsored', 'banner')}>{rnd.choice((prose(), '<p>' + prose() + '</p>'))}</{t}>"
        return [p for p, chance in ((head, 0.5), (menu, 0.8), (note, 0.3), (advert, 0.6)) if rnd.random() < chance]

    def after() -> list[str]:
        side = rnd.choice((f"<aside{attr('sidebar', 'widget')}><h3>{words(1, 3)}</h3><ul>{links(rnd.randint(2, 6))}</ul><p>{prose()}</p></aside>", f"<div{sure('sidebar', 'related')}><p>{prose()}</p>{links(3, 'p')}</div>"))
        form = rnd.choice((f"<form{attr('search', 'subscribe')}><p>{prose()}</p><label>{word()}</label><input name=q><button>{word()}</button></form>", f"<div{sure('newsletter', 'subscribe')}><p>{prose()}</p><form><input></form></div>"))
        reader = f"<{(t := rnd.choice(('section', 'div', 'ol')))}{sure('comments', 'comment-list', 'replies', 'discussion')}>" + "".join(rnd.choice((f"<div{sure('comment', 'reply')}><p>{prose()}</p></div>", f"<article{sure('comment', 'review')}><h4>{word()}</h4><p>{prose()}</p></article>", f"<p>{prose()}</p>")) for _ in range(rnd.randint(1, 6))) + f"</{t}>"
        share = f"<div{sure('share', 'social')}>{links(3, 'span')}</div>"
        advert = f"<div{sure('ad', 'advert', 'promo')}>{prose()}</div>"
        foot = rnd.choice((f"<footer{attr('footer')}>&copy; {word()}.example &middot; {prose()}</footer>", f"<footer><p>{prose()}</p><ul>{links(3)}</ul></footer>", f"<div{sure('footer', 'copyright')}><p>{prose()}</p></div>"))
        return [p for p, chance in ((share, 0.2), (reader, 0.35), (side, 0.4), (form, 0.3), (advert, 0.25), (foot, 0.9)) if rnd.random() < chance]

    made = []
    for _ in range(count):
        tail, head = after(), before()
        if rnd.random() < 0.25 and tail:
            head.append(tail.pop(rnd.randrange(len(tail))))
        plain = rnd.random() < PLAIN_SHARE
        if plain and rnd.random() < 0.4:  # bare paragraphs, or text without mark-up
            made.append(rnd.choice((f"{_MARK}{prose()}", main(True), f"<html><body>{main(True)}")))
            continue
        middle = main(plain)
        if rnd.random() < 0.3:
            middle = f"<div{attr('wrapper', 'page', 'container')}>{middle}</div>"
        close = "" if rnd.random() < 0.1 else "</body></html>"
        made.append(f"<!DOCTYPE html><html><head><title>{words(2, 6)}</title></head><body>{''.join(head)}{middle}{''.join(tail)}{close}")
    return made


def training_rows(pages: list[str]) -> list[tuple[list[list[str]], list[int]]]:
    """Features and labels of marked pages."""
    out = []
    for page in pages:
        found = blocks(page)
        truth = [MAIN if _MARK in b.text else OTHER for b in found]
        for b in found:
            b.text = b.text.replace(_MARK, "") or "-"
        out.append((features(found), truth))
    return out


def train(pages: list[str] | None = None) -> Chain:
    """A field fitted on marked pages."""
    return Chain().fit(training_rows(labelled_pages() if pages is None else pages))


def main_text(page: str | None, model: Chain) -> str:
    """The main text of one page."""
    found = blocks(page)
    return "\n".join(b.text for b, label in zip(found, model.decode(features(found)), strict=True) if label == MAIN)


def extract(pages: DataFrame, model: Chain | None = None) -> DataFrame:
    """Per page: page_id, url, text, n_chars."""
    shared = pages.sparkSession.sparkContext.broadcast(model or train())

    def make():
        def step(ids, urls, sources):
            texts = [main_text(s, shared.value) for s in sources]
            return [(i, u, t, len(t)) for i, u, t in zip(ids, urls, texts, strict=True)]

        return step

    return map_rows(pick(pages, "page_id", "url", "html"), fields(page_id="long", url="string", text="string", n_chars="long"), make)
