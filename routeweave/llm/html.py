"""Main text of web pages by a linear-chain conditional random field over the leaf blocks of the DOM.

A page is cut into leaf blocks: stretches of text between block-level tags, each with the tags and class words of its ancestors. Scripts, styles and comments never
become blocks. Each block has binary features of its ancestors and its text; two labels (main text, other) follow each other by learnt transitions;
the best sequence of labels is found by Viterbi.

The model is trained on labelled pages: training_pages() writes pages of many layouts with known labels (no page of the input is needed); fit() takes any such pages.
Defined results: null and empty html give an empty text; markup without blocks gives an empty text; unclosed comments and scripts run to the end of the page as in browsers. Quotes count
in values of attributes only; from the first tag on that would never end because of them, quotes do not count any more. A "<" without any ">" behind it is text. Nothing is capped; the
work is linear in a page. Repeated rows are judged each for itself; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import html as entities
import random
import re
from dataclasses import dataclass
from functools import cache, lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from routeweave.llm.common import map_arrow

# Element kinds of HTML.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
SILENT = frozenset("script style noscript template iframe object svg math canvas head title noembed noframes".split())
RAW = frozenset("script style textarea title iframe noembed noframes xmp".split())
MARKED = frozenset("article main nav header footer aside form menu ul ol table section figure blockquote pre h1 h2 h3 h4 h5 h6 p li td th button select option label legend dialog address details div textarea fieldset dl dt dd figcaption".split())
CLOSES_P = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())

# Words of class and id names that say what a part of a page is.
SIGNS = {
    "ad": "ad ads adv advert advertisement advertising banner promo promotion sponsor sponsored adsense affiliate",
    "nav": "nav navbar navigation menu breadcrumb breadcrumbs pager pagination toc tabs links skip",
    "side": "sidebar side aside widget rail related recommended popular trending secondary",
    "foot": "footer foot copyright legal bottom colophon",
    "head": "masthead topbar branding logo siteheader pageheader top",
    "note": "cookie cookies consent gdpr notice notification alert popup modal overlay newsletter subscribe subscription paywall warning message disclaimer",
    "talk": "comment comments commentlist disqus reply replies respond discussion reader responses feedback review",
    "form": "form search login signup register contact input",
    "share": "share sharing social follow twitter facebook tools toolbar meta byline author tags date rating print",
    "main": "content article post entry story main body text maintext articlebody entrycontent postcontent hentry page blog",
}
SIGN_OF = {w: k for k, words in SIGNS.items() for w in words.split()}

_TAG = re.compile(r"""<(/?)([a-zA-Z][^\s/>]*+)((?:[^>=]++|=\s*+"[^"]*+"|=\s*+'[^']*+'|=)*+)>""")
_OPEN = re.compile(r"</?[a-zA-Z]")
_LOOSE = re.compile(r"<(/?)([a-zA-Z][^\s/>]*+)([^>]*+)>")
_NAMES = re.compile(r"""\b(?:class|id|role|itemprop)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
_NAME_WORD = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")
_HIDDEN = re.compile(r"""(?:^|\s)(?:hidden(?=[\s=]|$)|aria-hidden\s*=\s*["']?true)|display\s*:\s*none""", re.I)
_SPACE = re.compile(r"\s+")


@lru_cache(1 << 16)
def signs(attrs: str) -> tuple[str, ...]:
    """What the class words of a tag say, at most once each."""
    found = set()
    for m in _NAMES.finditer(attrs):
        name = m[1] or m[2] or m[3] or ""
        for word in (name.lower(), *re.split(r"[\s_-]+", name.lower()), *(w.lower() for w in _NAME_WORD.findall(name))):
            if word in SIGN_OF:
                found.add(f"in:{SIGN_OF[word]}")
    return tuple(sorted(found))


@dataclass
class Block:
    text: str
    inside: frozenset
    own: str
    linked: int


def blocks(page: str) -> list[Block]:
    """Leaf blocks in page order."""
    out: list[Block] = []
    parts: list[str] = []
    linked = 0  # letters within links
    stack: list[tuple[str, frozenset, str]] = [("", frozenset(), "")]  # tag, what it is inside of, innermost marked tag
    open_tags: dict[str, int] = {}
    silent = links = 0
    at, n = 0, len(page)
    missing: dict[str, bool] = {}  # raw elements whose end tag does not come any more
    low = None
    tag_at = _TAG.match

    def flush() -> None:
        nonlocal linked
        if parts:
            text = _SPACE.sub(" ", entities.unescape("".join(parts))).strip()
            if text:
                out.append(Block(text, stack[-1][1], stack[-1][2], linked))
            parts.clear()
        linked = 0

    while at < n:
        lt = page.find("<", at)
        if lt < 0:
            lt = n
        if lt > at and not silent:
            piece = page[at:lt]
            parts.append(piece)
            if links:
                linked += len(piece)
        at = lt
        if at >= n:
            break
        if page.startswith("<!--", at):
            end = page.find("-->", at + 4)
            at = n if end < 0 else end + 3
            continue
        if page.startswith(("<!", "<?"), at):
            end = page.find(">", at)
            at = n if end < 0 else end + 1
            continue
        if not _OPEN.match(page, at):
            if not silent:
                parts.append("<")
            at += 1
            continue
        if page.find(">", at) < 0:
            if not silent:
                parts.append(page[at:])
            break
        m = tag_at(page, at)
        if not m:
            tag_at = _LOOSE.match
            m = tag_at(page, at)
        at = m.end()
        closing, tag, attrs = m[1], m[2].lower(), m[3]
        if tag == "br" or tag == "hr":
            parts.append(" ")
        if closing:
            if tag not in INLINE:
                flush()
            if open_tags.get(tag):
                while True:
                    name, *_ = stack.pop()
                    open_tags[name] -= 1
                    silent -= name in SILENT or name == "\0hidden"
                    links -= name == "a"
                    if name == tag:
                        break
            continue
        if tag not in INLINE and tag != "br":
            flush()
        if tag in CLOSES_P and stack[-1][0] == "p":
            stack.pop()
            open_tags["p"] -= 1
        elif tag in ("li", "option", "tr", "td", "th", "dt", "dd") and stack[-1][0] == tag:
            stack.pop()
            open_tags[tag] -= 1
        if tag in VOID or attrs.endswith("/") and tag in ("svg", "path"):
            continue
        if tag in RAW:
            if low is None:
                low = page.lower() if page.isascii() else "".join(c.lower() if c < "\x80" else c for c in page)
            end = -1 if missing.get(tag) else low.find(f"</{tag}", at)
            if end < 0:
                missing[tag] = True
                at = n
            else:
                at = end
                close = page.find(">", at)
                at = n if close < 0 else close + 1
            continue
        inside = stack[-1][1]
        if tag in MARKED:
            inside = inside | {f"<{tag}"}
        if attrs and "=" in attrs and (more := signs(attrs) if len(attrs) < 400 else signs.__wrapped__(attrs)):
            inside = inside.union(more)
        if tag not in INLINE and attrs and _HIDDEN.search(attrs):
            inside = inside | {"hidden"}
        stack.append((tag, inside, tag if tag in MARKED else stack[-1][2]))
        open_tags[tag] = open_tags.get(tag, 0) + 1
        silent += tag in SILENT
        links += tag == "a"
    flush()
    return out


_BESIDE = frozenset([*(f"in:{k}" for k in SIGNS if k != "main"), "hidden", "<nav", "<header", "<footer", "<aside", "<form", "<menu", "<button", "<select", "<dialog"])


def features(found: list[Block]) -> list[list[str]]:
    out = []
    for i, b in enumerate(found):
        text, n = b.text, len(b.text)
        words = text.count(" ") + 1
        names = ["bias", f"own:{b.own}", f"words:{min(words, 255).bit_length()}", f"links:{min(4, 4 * b.linked // max(n, 1))}"]
        names += b.inside
        if not b.inside & _BESIDE:
            names += ["clear", f"clear:{b.own}"]
        names.append(f"end:{text[-1] in '.!?…:;\"”»'}")
        if "©" in text or "copyright" in text[:200].lower():
            names.append("legal")
        if sum(map(text.count, "|»›·")) > 1:
            names.append("bars")
        if i == 0:
            names.append("first")
        if i == len(found) - 1:
            names.append("last")
        out.append(names)
    return out


@dataclass
class Model:
    weights: dict[str, tuple[float, float]]
    step: tuple[tuple[float, float], tuple[float, float]]

    def label(self, found: list[Block]) -> list[int]:
        """Best sequence of labels (1: main text) by Viterbi."""
        back, none = [], (0.0, 0.0)
        (oo, om), (mo, mm) = self.step
        other = main = 0.0
        for i, names in enumerate(features(found)):
            a = b = 0.0
            for name in names:
                x, y = self.weights.get(name, none)
                a += x
                b += y
            if i:
                to_o, to_m = (main + mo > other + oo), (main + mm > other + om)
                back.append((to_o, to_m))
                other, main = (main + mo if to_o else other + oo) + a, (main + mm if to_m else other + om) + b
            else:
                other, main = a, b
        labels = [int(main > other)]
        for to_o, to_m in reversed(back):
            labels.append(int(to_m if labels[-1] else to_o))
        return labels[::-1][: len(found)]

    def extract(self, page: str | None) -> str:
        found = blocks(page) if page else []
        return " ".join(b.text for b, y in zip(found, self.label(found), strict=True) if y) if found else ""


def train(pages: list[tuple[list[list[str]], list[int]]], steps: int = 350, rate: float = 0.3) -> Model:
    """Maximum conditional likelihood by forward and backward sums over all pages at once, with AdaGrad."""
    names = sorted({f for seq, _ in pages for fs in seq for f in fs})
    index = {f: i for i, f in enumerate(names)}
    longest, n = max(len(y) for _, y in pages), len(pages)
    size = np.array([len(y) for _, y in pages])
    x = np.zeros((n, longest, len(names)), np.float32)
    y = np.zeros((n, longest), np.int64)
    for p, (seq, ys) in enumerate(pages):
        y[p, : len(ys)] = ys
        for t, fs in enumerate(seq):
            x[p, t, [index[f] for f in fs]] = 1
    live = np.arange(longest)[None] < size[:, None]
    flat = x.reshape(-1, len(names))
    w, a = np.zeros((len(names), 2)), np.zeros((2, 2))
    sw, sa = np.full_like(w, 1e-8), np.full_like(a, 1e-8)
    gold = np.stack([(y == k) & live for k in (0, 1)], 2).astype(float)
    pair = live[:, 1:]
    gold_pair = np.array([[((y[:, :-1] == j) & (y[:, 1:] == k) & pair).sum() for k in (0, 1)] for j in (0, 1)], float)
    add = np.logaddexp
    for _ in range(steps):
        e = (flat @ w.astype(np.float32)).reshape(n, longest, 2).astype(float)
        fwd, bwd = np.zeros_like(e), np.zeros_like(e)
        fwd[:, 0] = e[:, 0]
        for t in range(1, longest):
            for k in (0, 1):
                fwd[:, t, k] = e[:, t, k] + add(fwd[:, t - 1, 0] + a[0, k], fwd[:, t - 1, 1] + a[1, k])
            fwd[~live[:, t], t] = fwd[~live[:, t], t - 1]
        for t in range(longest - 2, -1, -1):
            for j in (0, 1):
                bwd[:, t, j] = np.where(live[:, t + 1], add(a[j, 0] + e[:, t + 1, 0] + bwd[:, t + 1, 0], a[j, 1] + e[:, t + 1, 1] + bwd[:, t + 1, 1]), 0)
        z = add(fwd[:, -1, 0], fwd[:, -1, 1])
        node = np.exp(np.minimum(fwd + bwd - z[:, None, None], 0)) * live[:, :, None]
        edge = np.zeros((2, 2))
        for j in (0, 1):
            for k in (0, 1):
                edge[j, k] = (np.exp(np.minimum(fwd[:, :-1, j] + a[j, k] + e[:, 1:, k] + bwd[:, 1:, k] - z[:, None], 0)) * pair).sum()
        gw = flat.T @ (gold - node).reshape(-1, 2) / n - 2e-4 * w
        ga = (gold_pair - edge) / n - 2e-4 * a
        sw += gw * gw
        sa += ga * ga
        w += rate * gw / np.sqrt(sw)
        a += rate * ga / np.sqrt(sa)
    w, a = np.round(w, 6), np.round(a, 6)
    return Model({f: (float(w[i, 0]), float(w[i, 1])) for f, i in index.items()}, tuple(tuple(map(float, r)) for r in a))


_MARK = "¤"  # labels of the written pages: blocks that hold it are main text


def training_pages(count: int = 320, seed: int = 11) -> list[str]:
    """Pages of many layouts; blocks of main text start with a mark, which training takes off."""
    rng = random.Random(seed)
    pick = rng.choice

    def word() -> str:
        return "".join(pick(("an", "er", "the", "on", "ti", "le", "ou", "ge", "si", "ra", "en", "mo")) for _ in range(rng.randint(1, 4)))

    def words(a: int, b: int) -> str:
        return " ".join(word() for _ in range(rng.randint(a, b))).capitalize()

    def sentence(a: int = 4, b: int = 30) -> str:
        return words(a, b) + pick((".", ".", ".", "!", "?", "...", ""))

    def link(text: str | None = None) -> str:
        return f'<a href="/{word()}">{text or words(1, 4)}</a>'

    def prose() -> str:
        text = " ".join(sentence() for _ in range(rng.randint(1, 6)))
        if rng.random() < 0.3:
            text = f"{sentence()} <b>{words(1, 3)}</b> {link()} {text}"
        if rng.random() < 0.15:
            text = f"<b>{text}"
        if rng.random() < 0.15:
            text += f"<br>{sentence()}"
        return text

    def menu() -> str:
        items = [link() for _ in range(rng.randint(2, 9))]
        body = "<ul>" + "".join(f"<li>{x}</li>" for x in items) + "</ul>" if rng.random() < 0.7 else " | ".join(items)
        return pick((f"<nav>{body}</nav>", f'<div class="{pick(("menu", "navbar", "main-nav", "breadcrumbs", "top-menu", "pagination"))}">{body}</div>', f"<menu>{body}</menu>"))

    def advert() -> str:
        text = pick((sentence(), link(), prose(), f"<p>{sentence()}</p>"))
        return f'<{(t := pick(("div", "section", "aside", "p")))} class="{pick(("ad", "ads", "advert", "ad-banner", "sponsored", "promo", "banner-ad", "advertisement"))}">{text}</{t}>'

    def side() -> str:
        body = "".join(pick((f"<li>{link()}</li>", f"<p>{sentence()}</p>", f"<h3>{words(1, 4)}</h3>")) for _ in range(rng.randint(1, 6)))
        return pick((f"<aside>{body}</aside>", f'<div class="{pick(("sidebar", "widget", "related", "right-rail", "recommended"))}">{body}</div>'))

    def notice() -> str:
        text = pick((f"<p>{sentence()}</p><button>{words(1, 2)}</button>", sentence(), f"<p>{prose()}</p>"))
        return f'<div {pick(("class", "id"))}="{pick(("cookie-banner", "notice", "consent", "newsletter", "alert", "popup", "cookie-notice", "subscribe", "gdpr"))}">{text}</div>'

    def form() -> str:
        return f'<form action="/s"><label>{words(1, 3)}</label><input name="q"><select><option>{word()}</option><option>{word()}</option></select><p>{sentence()}</p><button>{word()}</button></form>'

    def talk() -> str:
        one = lambda: pick((f'<div class="comment"><p>{prose()}</p></div>', f"<li><b>{word()}</b>: {prose()}</li>", f"<p>{prose()}</p>"))
        return f'<{(t := pick(("section", "div", "ol")))} {pick(("class", "id"))}="{pick(("comments", "comment-list", "reader-comments", "discussion", "disqus_thread", "responses"))}"><h3>{words(1, 3)}</h3>{"".join(one() for _ in range(rng.randint(1, 5)))}</{t}>'

    def share() -> str:
        return f'<div class="{pick(("share", "social-links", "tags", "toolbar"))}">{link()} {link()} {link()}</div>'

    def head() -> str:
        body = pick((f"<h1>{words(1, 3)}</h1>", f"<div>{link()}</div>", f"<p>{words(2, 6)}</p>")) + (menu() if rng.random() < 0.5 else "")
        return pick((f"<header>{body}</header>", f'<div class="{pick(("site-header", "masthead", "topbar", "page-header"))}">{body}</div>'))

    def foot() -> str:
        text = pick((f"&copy; {words(1, 3)} &middot; {sentence()}", f"<p>{sentence()}</p>{link()}", f"Copyright {words(1, 4)}", f"<p>{prose()}</p>"))
        return pick((f"<footer>{text}</footer>", f'<div class="{pick(("footer", "site-footer", "legal", "page-footer"))}">{text}</div>'))

    def main() -> str:
        title = f"<h1>{_MARK}{words(1, 14)}{pick(('', '.'))}</h1>"
        parts = [pick((title, title, title, f"<header>{title}</header>")) if rng.random() < 0.5 else title] if rng.random() < 0.85 else []
        for _ in range(rng.randint(1, 9)):
            parts.append(
                pick(
                    (
                        *[f"<p>{_MARK}{prose()}</p>"] * 8,
                        f"<p>{_MARK}{prose()}",
                        *[f"<p>{_MARK}{words(1, 6)}{pick(('', '.'))}</p>"] * 2,
                        f"<h2>{_MARK}{words(1, 6)}</h2>",
                        f"<ul><li>{_MARK}{sentence()}</li><li>{_MARK}{sentence()}</li></ul>",
                        f"<blockquote>{_MARK}{prose()}</blockquote>",
                        f"<table><tr><td>{_MARK}{words(1, 3)}</td><td>{_MARK}{words(1, 3)}</td></tr></table>",
                        f"<pre>{_MARK}{words(3, 9)}</pre>",
                        f"<figure><figcaption>{_MARK}{sentence()}</figcaption></figure>",
                    )
                )
            )
            if rng.random() < 0.2:
                parts.append(pick((advert, advert, share, notice, side, form, menu))())
        if rng.random() < 0.1:
            parts.append(talk())
        body = "".join(parts)
        kind = rng.random()
        if kind < 0.45:
            return f"<article>{body}</article>"
        if kind < 0.6:
            return f"<main>{body}</main>"
        if kind < 0.7:
            return f'<main><article class="{pick(("post", "entry", "story"))}">{body}</article></main>'
        if kind < 0.88:
            return f'<div {pick(("class", "id"))}="{pick(("content", "post-content", "article-body", "entry-content", "main", "story", "main-content"))}">{body}</div>'
        return f"<div>{body}</div>" if kind < 0.94 else body

    pages = []
    for _ in range(count):
        before = [f() for f in (head, menu, advert, notice, form, side) if rng.random() < 0.45]
        after = [f() for f in (side, talk, share, advert, notice, form, menu, foot) if rng.random() < 0.4]
        rng.shuffle(before)
        if rng.random() < 0.2:
            before = []
        if rng.random() < 0.2:
            after = []
        extra = f"<script>var t='<p>{word()}</p>';</script>" if rng.random() < 0.5 else ""
        body = "".join([*before, extra, main(), *after])
        if rng.random() < 0.3:
            body = f'<div class="{pick(("page", "wrapper", "container"))}">{body}</div>'
        pages.append(f"<!DOCTYPE html><html><head><title>{words(2, 8)}</title></head><body>{body}</body></html>")
    return pages


def fit(pages: list[str] | None = None) -> Model:
    """Train on pages whose blocks of main text start with the mark."""
    data = []
    for page in pages or training_pages():
        found = blocks(page)
        labels = [int(b.text.startswith(_MARK)) for b in found]
        for b in found:
            b.text = b.text.removeprefix(_MARK).strip() or "."
        if found:
            data.append((features(found), labels))
    return train(data)


@cache
def default_model() -> Model:
    return fit()


def extract(pages: DataFrame, model: Model | None = None) -> DataFrame:
    """page_id, url, text, n_chars of every row."""
    sent = pages.sparkSession.sparkContext.broadcast(model or default_model())

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = [sent.value.extract(x.as_py()) for x in batch.column("html")]
        return pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], ["page_id", "url", "text", "n_chars"])

    return map_arrow(pages.select("page_id", "url", "html"), kernel, "page_id long, url string, text string, n_chars long")
