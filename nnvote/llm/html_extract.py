"""Main-text extraction with a tree-structured graphical model over DOM nodes.

A page is parsed into a tree of block elements (inline markup is transparent). Every
node has a hidden label, content or not. Unary potentials are log-linear in the tag,
the words of class, id and role, and shape features of the text; parent-child
potentials tie a node to the element around it, with one table for children that carry
evidence of their own and one for those that don't. Sum-product messages, upward from
the leaves and downward from the root, give exact content marginals. The parameters
are fitted by maximum likelihood on labelled pages (gradient: observed minus expected
counts, the latter from the same messages). labelled_pages() makes such pages from
page grammars of many layouts; a caller with labelled pages passes those instead.

Text of nodes whose marginal is one half or more is returned: character references
decoded, white space inside a block one space, blocks joined by a line feed.
Scripts, styles, head, comments and form controls carry no text at all.

Defined results: null or empty html, and html without text, give an empty text.
Truncated pages keep what came before the break; an unfinished tag at the end is
dropped. Rows that repeat are extracted each. Further columns are ignored; an empty
table gives no rows.
"""

from __future__ import annotations

import html as entities
import random
import re
from collections.abc import Iterator
from functools import lru_cache
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: HTML element classes.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd mark nobr q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
SILENT = frozenset("script style noscript template iframe svg math object canvas audio video textarea title select head".split())
RAW = frozenset("script style textarea title noscript iframe xmp".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section summary table ul".split())
SIBLINGS = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "tbody": ("thead", "tbody", "tr", "td", "th"), "tfoot": ("tbody", "tr", "td", "th")}
SCOPES = frozenset("table ul ol dl select body html article section div main aside nav".split())
#: Word families of class, id and role that say what a block is.
FAMILIES = {
    "menu": "nav navbar navigation menu breadcrumb breadcrumbs pagination pager tabs toc".split(),
    "header": "header masthead topbar banner logo branding".split(),
    "footer": "footer copyright colophon bottom contentinfo".split(),
    "side": "sidebar side aside widget related recommended rail complementary popular trending more".split(),
    "notice": "cookie cookies consent gdpr notice alert popup modal overlay paywall toast message warning disclaimer".split(),
    "ad": "ad ads advert advertisement adverts sponsor sponsored promo promotion adsense dfp banner-ad".split(),
    "form": "form search login signup signin subscribe subscription newsletter register input".split(),
    "comment": "comment comments discussion reply replies respond disqus reader feedback responses".split(),
    "share": "share sharing social follow tags meta toolbar".split(),
    "body": "article content main post entry story body text prose".split(),
}
FAMILY_OF = {w: k for k, words in FAMILIES.items() for w in words}
LANDMARKS = frozenset("nav header footer aside form main article menu dialog button label section fieldset".split())

TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*\"|'[^']*')*+)>")
LOOSE = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)([^>]*)>")
ATTRIBUTE = re.compile(r"\b(class|id|role)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+)", re.IGNORECASE)
WORD = re.compile(r"[a-z]+")


class Page(NamedTuple):
    tags: list[str]
    parents: list[int]
    families: list[frozenset[str]]
    text: list[int]
    linked: list[int]
    stops: list[int]
    blocks: list[tuple[int, str]]
    marks: list[str]


def _families(attributes: str) -> tuple[frozenset[str], str]:
    if "=" not in attributes:
        return frozenset(), ""
    found, mark = set(), ""
    for name, value in ATTRIBUTE.findall(attributes):
        value = value.strip("\"'").lower()
        found.update(FAMILY_OF[w] for w in WORD.findall(value) if w in FAMILY_OF)
        if name.lower() == "id":
            mark = value
    return frozenset(found), mark


def parse(source: str) -> Page:
    """The tree of block elements in page order; node 0 is the page itself."""
    page = Page(["#page"], [-1], [frozenset()], [0], [0], [0], [], [""])
    tags, parents, families, sizes, linked, stops, blocks, marks = page
    stack: list[tuple[str, int]] = [("#page", 0)]
    buffer: list[str] = []
    links = 0
    silent = 0
    pattern = TAG

    def flush() -> None:
        if buffer:
            joined = " ".join(entities.unescape("".join(buffer)).split())
            buffer.clear()
            if joined:
                node = stack[-1][1]
                blocks.append((node, joined))
                sizes[node] += len(joined)
                stops[node] += sum(joined.count(c) for c in ".!?")

    def close(to: int) -> None:
        nonlocal links, silent
        while len(stack) > to:
            name, node = stack[-1]
            if name not in INLINE:
                flush()
            links -= name == "a"
            silent -= name in SILENT
            stack.pop()

    at, n = 0, len(source)
    while at < n:
        lt = source.find("<", at)
        if lt < 0:
            lt = n
        if lt > at and not silent:
            chunk = source[at:lt]
            buffer.append(chunk)
            if links:
                linked[stack[-1][1]] += len(chunk)
        if lt == n:
            break
        follow = source[lt + 1 : lt + 2]
        if follow in ("!", "?"):
            end = source.find("-->", lt + 4) if source.startswith("<!--", lt) else source.find(">", lt)
            if end < 0:
                break
            at = end + (3 if source.startswith("<!--", lt) else 1)
            continue
        if not (follow.isalpha() or follow == "/"):
            if not silent:
                buffer.append("<")
            at = lt + 1
            continue
        found = pattern.match(source, lt)
        if found is None and pattern is TAG:
            pattern = LOOSE
            found = pattern.match(source, lt)
        if found is None:
            end = source.find(">", lt)
            if end < 0:
                break
            at = end + 1
            continue
        at = found.end()
        name = found[2].lower()
        if found[1]:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i][0] == name:
                    close(i)
                    break
                if name in INLINE and stack[i][0] not in INLINE:
                    break
            continue
        if name in INLINE:
            if name == "br":
                buffer.append(" ")
            elif name not in VOID:
                stack.append((name, stack[-1][1]))
                links += name == "a"
            continue
        if name in CLOSES_P:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i][0] == "p":
                    close(i)
                    break
                if stack[i][0] not in INLINE:
                    break
        if name in SIBLINGS:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i][0] in SIBLINGS[name]:
                    close(i)
                    if name not in ("tr", "tbody", "tfoot"):
                        break
                elif stack[i][0] in SCOPES:
                    break
        flush()
        if name in VOID:
            continue
        if name == "body":
            for i in range(len(stack) - 1, 0, -1):
                if stack[i][0] == "head":
                    close(i)
                    break
        above = stack[-1][1]
        words, mark = _families(found[3])
        tags.append(name)
        parents.append(above)
        families.append(words)
        sizes.append(0)
        linked.append(0)
        stops.append(0)
        marks.append(mark)
        if found[3].endswith("/") and name in ("svg", "math", "script"):
            continue
        stack.append((name, len(tags) - 1))
        silent += name in SILENT
        if name in RAW:
            end = re.compile(f"</{name}", re.IGNORECASE).search(source, at)
            if end is None:
                break
            at = end.start()
    close(1)
    flush()
    return page


def features(page: Page) -> tuple[list[list[str]], list[int]]:
    """Names of the active features of each node, and the kind of edge to its parent."""
    n = len(page.tags)
    total, linked, blocks = list(page.text), list(page.linked), [0] * n
    for i in range(n - 1, 0, -1):
        p = page.parents[i]
        total[p] += total[i]
        linked[p] += linked[i]
        blocks[p] += blocks[i] + (page.text[i] > 0)
    names, kinds = [], []
    whole = max(1, total[0])
    for i in range(n):
        tag, words = page.tags[i], page.families[i]
        above = page.tags[page.parents[i]] if i else ""
        own = ["bias", f"tag={tag}", f"above={above}>{tag}" if tag in ("header", "footer", "h1", "h2", "p", "div", "section", "ul", "ol", "li") else "above"]
        own += [f"word={w}" for w in words] or ["word="]
        size = page.text[i]
        own.append("size=" + ("0" if not size else "a" if size < 25 else "b" if size < 80 else "c" if size < 300 else "d"))
        if total[i]:
            density = linked[i] / total[i]
            own.append("links=" + ("0" if density == 0 else "a" if density < 0.3 else "b" if density < 0.7 else "c"))
            share = total[i] / whole
            own.append("share=" + ("a" if share < 0.02 else "b" if share < 0.2 else "c" if share < 0.6 else "d"))
        if size:
            own.append("stops" if page.stops[i] else "nostops")
        names.append(own)
        kinds.append(1 if words or tag in LANDMARKS else 0)
    return names, kinds


class Forest(NamedTuple):
    """Nodes of many pages, each page's root first; depth orders the messages."""

    parents: np.ndarray
    kinds: np.ndarray
    levels: list[np.ndarray]
    rows: np.ndarray
    columns: np.ndarray
    n: int


def forest(pages: list[Page], index: dict[str, int], grow: bool = False) -> Forest:
    parents, kinds, depth, rows, columns = [], [], [], [], []
    for page in pages:
        base = len(parents)
        names, edge = features(page)
        for i, own in enumerate(names):
            p = page.parents[i]
            parents.append(base + p if p >= 0 else -1)
            depth.append(depth[base + p] + 1 if p >= 0 else 0)
            for name in own:
                k = index.setdefault(name, len(index)) if grow else index.get(name, -1)
                if k >= 0:
                    rows.append(base + i)
                    columns.append(k)
        kinds += edge
    d = np.array(depth)
    order = np.argsort(d, kind="stable")
    levels = np.split(order, np.flatnonzero(np.diff(d[order])) + 1) if len(d) else []
    return Forest(np.array(parents), np.array(kinds), levels, np.array(rows, int), np.array(columns, int), len(parents))


def sum_product(f: Forest, unary: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Log beliefs (n, 2), upward messages to the parent (n, 2), and beliefs without what comes from above (n, 2)."""
    up = unary.copy()
    message = np.zeros((f.n, 2))
    for level in reversed(f.levels[1:]):
        inner = up[level][:, None, :] + edges[f.kinds[level]]
        message[level] = np.logaddexp(inner[..., 0], inner[..., 1])
        np.add.at(up, f.parents[level], message[level])
    belief = up.copy()
    for level in f.levels[1:]:
        rest = belief[f.parents[level]] - message[level]
        inner = rest[:, :, None] + edges[f.kinds[level]]
        belief[level] += np.logaddexp(inner[:, 0], inner[:, 1])
    return belief, message, up


class Model(NamedTuple):
    index: dict[str, int]
    weights: np.ndarray
    edges: np.ndarray


def _unary(f: Forest, weights: np.ndarray) -> np.ndarray:
    unary = np.zeros((f.n, 2))
    np.add.at(unary[:, 1], f.rows, weights[f.columns])
    return unary


def marginals(f: Forest, model: Model) -> np.ndarray:
    belief, _, _ = sum_product(f, _unary(f, model.weights), model.edges)
    return 1 / (1 + np.exp(np.clip(belief[:, 0] - belief[:, 1], -500, 500)))


def fit(pages: list[Page], labels: list[list[int]], steps: int = 300, rate: float = 0.1, decay: float = 2e-4) -> Model:
    """Maximum likelihood with a Gaussian prior, by Adam on observed minus expected counts."""
    index: dict[str, int] = {}
    f = forest(pages, index, grow=True)
    y = np.concatenate([np.array(x) for x in labels])
    weights, edges = np.zeros(len(index)), np.zeros((2, 2, 2))
    child = np.flatnonzero(f.parents >= 0)
    seen = np.zeros((2, 2, 2))
    np.add.at(seen, (f.kinds[child], y[f.parents[child]], y[child]), 1)
    theta = np.concatenate([weights, edges.ravel()])
    first, second = np.zeros_like(theta), np.zeros_like(theta)
    for step in range(1, steps + 1):
        weights, edges = theta[: len(index)], theta[len(index) :].reshape(2, 2, 2)
        belief, message, up = sum_product(f, _unary(f, weights), edges)
        p = 1 / (1 + np.exp(np.clip(belief[:, 0] - belief[:, 1], -500, 500)))
        gradient = np.zeros(len(index))
        np.add.at(gradient, f.columns, (y - p)[f.rows])
        pair = (belief[f.parents[child]] - message[child])[:, :, None] + edges[f.kinds[child]] + up[child][:, None, :]
        pair = np.exp(pair - pair.max(axis=(1, 2), keepdims=True))
        pair /= pair.sum(axis=(1, 2), keepdims=True)
        expected = np.zeros((2, 2, 2))
        np.add.at(expected, f.kinds[child], pair)
        g = np.concatenate([gradient, (seen - expected).ravel()]) / len(pages) - decay * theta * 10
        first = 0.9 * first + 0.1 * g
        second = 0.999 * second + 0.001 * g * g
        theta = theta + rate * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-8)
    return Model(index, theta[: len(index)], theta[len(index) :].reshape(2, 2, 2))


def labelled_pages(n: int = 400, seed: int = 11) -> list[tuple[str, list[str]]]:
    """Pages of many layouts with the blocks of their article. Words are made up; the layouts vary in landmarks,
    class names, nesting, broken markup and in what stands inside the article without being part of it."""
    rng = random.Random(seed)
    return [_page(rng) for _ in range(n)]


def _words(rng: random.Random, lo: int, hi: int) -> str:
    syllables = "ba de ki lo mu ne pra sto ti ur we xi zan or el in ath ger".split()
    words = ["".join(rng.choice(syllables) for _ in range(rng.randint(1, 4))) for _ in range(rng.randint(lo, hi))]
    return " ".join(words)


def _sentences(rng: random.Random, lo: int, hi: int) -> str:
    return " ".join(_words(rng, 1, 14).capitalize() + "." for _ in range(rng.randint(lo, hi)))


def _links(rng: random.Random, lo: int, hi: int) -> str:
    items = [f'<a href="/{i}">{_words(rng, 1, 4)}</a>' for i in range(rng.randint(lo, hi))]
    if rng.random() < 0.7:
        return "<ul>" + "".join(f"<li>{x}{rng.choice(['</li>', ''])}" for x in items) + "</ul>"
    return " | ".join(items)


def _wrapped(rng: random.Random, family: str, tags: tuple[str, ...], inner: str) -> str:
    word = rng.choice(FAMILIES[family])
    tag = rng.choice(tags)
    plain = tag in LANDMARKS and tag != "section" and rng.random() < 0.6
    name = "" if plain else f' {rng.choice(["class", "id", "class"])}="{rng.choice(["", "site-", "l-", "js "])}{word}{rng.choice(["", "-box", " wide", "-1"])}"'
    return f"<{tag}{name}>{inner}</{tag}>"


def _boilerplate(rng: random.Random, family: str) -> str:
    if family == "menu":
        return _wrapped(rng, "menu", ("nav", "div", "ul", "nav"), _links(rng, 2, 9))
    if family == "header":
        return _wrapped(rng, "header", ("header", "div", "header"), f"<h1>{_words(rng, 1, 4)}</h1>" * (rng.random() < 0.4) + f"<p>{_words(rng, 2, 8)}</p>" + _links(rng, 0, 4))
    if family == "footer":
        return _wrapped(rng, "footer", ("footer", "footer", "div"), f"&copy; {_words(rng, 1, 3)} &middot; {_sentences(rng, 0, 2)}" + _links(rng, 0, 4) * (rng.random() < 0.5))
    if family == "side":
        return _wrapped(rng, "side", ("aside", "div", "section", "aside"), f"<h3>{_words(rng, 1, 3)}</h3>" + (_links(rng, 2, 6) if rng.random() < 0.6 else f"<p>{_sentences(rng, 1, 4)}</p>"))
    if family == "notice":
        return _wrapped(rng, "notice", ("div", "section", "dialog"), f"<p>{_sentences(rng, 1, 3)}</p>" + f"<button>{_words(rng, 1, 2)}</button>" * rng.randint(0, 2))
    if family == "ad":
        text = _sentences(rng, 1, 3)
        return _wrapped(rng, "ad", ("div", "div", "aside", "section"), text if rng.random() < 0.6 else f"<p>{text}</p>")
    if family == "form":
        return _wrapped(rng, "form", ("form", "form", "div"), f"<label>{_words(rng, 1, 4)}</label><input type=text><p>{_sentences(rng, 0, 2)}</p><button>{_words(rng, 1, 2)}</button>")
    if family == "share":
        return _wrapped(rng, "share", ("div", "ul"), _links(rng, 1, 5))
    each = "".join(f'<{t}{rng.choice(["", " class=comment"])}><p><b>{_words(rng, 1, 2)}</b></p><p>{_sentences(rng, 1, 4)}</p></{t}>' for t in [rng.choice(["div", "li", "article"])] * rng.randint(1, 5))
    return _wrapped(rng, "comment", ("section", "div", "ol"), f"<h2>{_words(rng, 1, 3)}</h2>" + each)


def _article(rng: random.Random) -> tuple[str, list[str]]:
    kept, out = [], []

    def block(tag: str, text: str, shown: str | None = None) -> None:
        kept.append(text)
        out.append(f"<{tag}>{shown or text}" + rng.choice(["", f"</{tag}>", f"</{tag}>", f"</{tag}>"] if tag in ("p", "li") else [f"</{tag}>"]))

    if rng.random() < 0.9:
        title = _words(rng, 2, 10).capitalize()
        kept.append(title)
        heading = f"<h1>{title}</h1>"
        out.append(f"<header>{heading}</header>" if rng.random() < 0.15 else heading)
    for _ in range(rng.randint(1, 14)):
        kind = rng.random()
        if kind < 0.66:
            text = _sentences(rng, 1, rng.choice([1, 3, 9]))
            cut = text.find(" ") + 1
            block("p", text, rng.choice([text, text, f"<b>{text}", f"<b>{text}<br>", f'{text[:cut]}<a href="#">{text[cut:]}</a>']))
        elif kind < 0.78:
            block(rng.choice(["h2", "h3"]), _words(rng, 1, 6))
        elif kind < 0.86:
            out.append(f"<{(t := rng.choice(['ul', 'ol']))}>")
            for _ in range(rng.randint(1, 4)):
                block("li", _words(rng, 1, 12))
            out.append(f"</{t}>")
        elif kind < 0.9:
            out.append("<blockquote>")
            block("p", _sentences(rng, 1, 3))
            out.append("</blockquote>")
        elif kind < 0.94:
            out.append("<table><tr>")
            for _ in range(rng.randint(1, 4)):
                block("td", _words(rng, 1, 3))
            out.append("</tr></table>")
        else:
            out.append("<div>" + _boilerplate(rng, rng.choice(["ad", "side", "form", "share", "notice"])) + "</div>" if rng.random() < 0.3 else _boilerplate(rng, rng.choice(["ad", "side", "form", "share", "notice"])))
    return "".join(out), kept


def _page(rng: random.Random) -> tuple[str, list[str]]:
    inner, kept = _article(rng)
    holder = rng.choice(["article", "article", "main", "div", "section", "main/article", "div/article", "main/div"])
    for tag in reversed(holder.split("/")):
        name = f' {rng.choice(["class", "id"])}="{rng.choice(["", "the-", "page-"])}{rng.choice(FAMILIES["body"])}"' if tag in ("div", "section") or rng.random() < 0.3 else ""
        inner = f'<{tag}{name} data-content="1">{inner}</{tag}>' if tag == holder.split("/")[-1] else f"<{tag}{name}>{inner}</{tag}>"
    before = [x for x in ("menu", "header", "notice", "ad", "form", "menu") if rng.random() < 0.45]
    after = [x for x in ("side", "comment", "ad", "share", "form", "footer", "footer", "notice", "menu") if rng.random() < 0.4]
    rng.shuffle(before)
    body = "".join(_boilerplate(rng, x) for x in before) + inner + "".join(_boilerplate(rng, x) for x in after)
    if rng.random() < 0.3:
        body = f'<div id="{rng.choice(["page", "wrapper", "container"])}">{body}</div>'
    whole = f"<!DOCTYPE html><html><head><title>{_words(rng, 1, 5)}</title><style>p{{}}</style></head><body>{body}</body></html>"
    return whole, kept


def labels_of(page: Page, kept: list[str]) -> list[int]:
    """Node labels from the article's blocks in page order: nodes of those blocks, and elements whose whole text is theirs."""
    n = len(page.tags)
    good, total, at = [0] * n, [0] * n, 0
    for node, text in page.blocks:
        total[node] += 1
        if at < len(kept) and text == " ".join(kept[at].split()):
            good[node] += 1
            at += 1
    label = [0] * n
    for i in range(n - 1, 0, -1):
        own = total[i]
        label[i] = int(own > 0 and 2 * good[i] >= own)
        p = page.parents[i]
        good[p] += good[i]
        total[p] += total[i]
    inside = [False] * n
    for i in range(1, n):
        holds = good[i] >= 0.6 * total[i] and good[i] > 0 and page.tags[i] not in ("body", "html") and good[i] >= 1
        inside[i] = holds and (page.tags[i] in ("article", "main", "div", "section") or inside[page.parents[i]])
        label[i] = label[i] or int(inside[i])
    return label


@lru_cache(maxsize=4)
def default_model(n: int = 400, seed: int = 11) -> Model:
    """Fitted on n generated pages: the bound of its training sample."""
    pages, labels = [], []
    for source, kept in labelled_pages(n, seed):
        page = parse(source)
        pages.append(page)
        labels.append(labels_of(page, kept))
    return fit(pages, labels)


def extract(sources: list[str], model: Model) -> list[str]:
    """Main text of each page."""
    pages = [parse(s) for s in sources]
    f = forest(pages, model.index)
    keep = marginals(f, model) >= 0.5
    out, base = [], 0
    for page in pages:
        out.append("\n".join(text for node, text in page.blocks if keep[base + node]))
        base += len(page.tags)
    return out


def _texts(model: Model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 128):
                part = batch.slice(at, 128)
                found = extract([x or "" for x in part.column("html").to_pylist()], model)
                sizes = pa.array([len(x) for x in found], pa.int64())
                yield pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), pa.array(found, pa.string()), sizes], names=["page_id", "url", "text", "n_chars"])

    return run


def main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", model: Model | None = None) -> DataFrame:
    """page_id, url, text, n_chars of every page. A map over the scan, without a shuffle."""
    source = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).alias("html"))
    return source.mapInArrow(_texts(model or default_model()), "page_id long, url string, text string, n_chars long")
