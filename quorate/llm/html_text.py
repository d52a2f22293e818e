"""Main text of web pages by a tree-structured graphical model.

The block elements of a page form a tree. Each has a hidden label, content or not. A node's own potential is a linear
score of its tag, class and id words, text and link density; each parent-child edge has a table of four potentials.
Sum-product messages, once upwards and once downwards, give every node's exact marginal; a run of text belongs to the
block element around it and is kept where that element is more likely content than not. Weights are fitted by gradient
steps on the likelihood of labelled pages, whose gradient the same messages provide. The labelled pages are generated:
articles in many layouts among menus, headers, footers, sidebars, notices, adverts, forms, and reader comments.

Scripts, styles, comments and other invisible elements never become nodes. The first tag or text of the body closes a
head that is not closed itself; a player, canvas or list of options without an end tag hides nothing. Unclosed and crossing tags are repaired as
browsers do for the common cases. Character references are decoded, white space inside a block becomes one space,
blocks are joined by two line breaks. A null or empty page has empty text; a long
one is read in time in proportion to its length. Rows are independent, so repeated rows and
ties need no rule; rows with null ids are kept; other columns are ignored. Empty tables give empty results.
"""

from __future__ import annotations

import html
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from quorate import runtime

# How HTML elements behave.
HIDDEN = frozenset("script style noscript template head title svg iframe object canvas audio video select option datalist".split())
RAW = frozenset("script style title textarea noscript iframe".split())
IN_HEAD = frozenset("base link meta template".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCKS = frozenset(
    "html body main article section div p h1 h2 h3 h4 h5 h6 header footer nav aside ul ol li dl dt dd table thead tbody tfoot tr td th caption form fieldset legend label button textarea figure figcaption blockquote pre address details summary dialog center hgroup menu search".split()
)
CLOSES_P = BLOCKS - {"html", "body", "td", "th", "tr", "thead", "tbody", "tfoot", "caption", "label", "button", "legend"}
SIBLINGS = {"li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table", "tbody", "thead", "tfoot"}), "td": ({"td", "th"}, {"tr"}), "th": ({"td", "th"}, {"tr"})}

# Groups of tags and of class or id words that speak for or against content.
TAG_GROUPS = ({"article"}, {"main"}, {"section"}, {"div", "center"}, {"p"}, {"h1", "h2", "h3", "h4", "h5", "h6", "hgroup"}, {"header"}, {"footer"}, {"nav", "menu", "search"}, {"aside"}, {"ul", "ol", "dl"}, {"li", "dt", "dd"}, {"table", "thead", "tbody", "tfoot", "tr", "td", "th", "caption"}, {"form", "fieldset", "legend", "label", "button", "textarea", "dialog"}, {"blockquote", "pre", "figure", "figcaption"}, {"html", "body"})
WORD_GROUPS = (
    {"content", "article", "post", "entry", "story", "text", "body", "main", "page", "prose", "copy"},
    {"nav", "navbar", "navigation", "menu", "breadcrumb", "breadcrumbs", "tabs", "toc", "pagination", "pager", "links"},
    {"header", "masthead", "topbar", "top", "logo", "branding"},
    {"footer", "bottom", "copyright", "legal", "colophon"},
    {"sidebar", "aside", "side", "rail", "widget", "related", "recommended", "popular", "more", "tags"},
    {"ad", "ads", "advert", "advertisement", "adsense", "banner", "promo", "promotion", "sponsor", "sponsored", "commercial"},
    {"cookie", "cookies", "consent", "notice", "alert", "popup", "modal", "gdpr", "newsletter", "subscribe", "overlay", "privacy", "message"},
    {"comment", "comments", "disqus", "reply", "replies", "discussion", "respond", "responses"},
    {"share", "sharing", "social", "follow", "login", "signup", "search", "form", "meta", "byline", "author", "toolbar", "skip"},
)
N_FEATURES = 1 + len(TAG_GROUPS) + len(WORD_GROUPS) + 6

_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^>"']*+(?:"[^"]*+"[^>"']*+|'[^']*+'[^>"']*+)*+)>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^>]*)>|<[!?/][^>]*>""", re.S)
_NAMED = re.compile(r"""(?:^|[\s"'])(?:class|id|role|aria-label)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
_PARTS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")
_WORD_GROUP = {w: k for k, ws in enumerate(WORD_GROUPS) for w in ws}
_TAG_GROUP = {t: k for k, ts in enumerate(TAG_GROUPS) for t in ts}


class Page:
    """Block tree of a page: parents, tags and attribute words of its nodes, and its runs of text in order."""

    def __init__(self, source: str):
        self.parent, self.tag, self.words = [-1], ["html"], [frozenset()]
        self.runs: list[tuple[int, str, int]] = []  # node, text, length of link text
        self._read(source)

    def _read(self, source: str) -> None:
        stack = [0]
        parts: list[str] = []
        linked, in_link, hidden = 0, False, 0
        parent, tags, words = self.parent, self.tag, self.words

        def flush() -> None:
            nonlocal linked
            if parts:
                text = " ".join(html.unescape("".join(parts)).split())
                if text:
                    self.runs.append((stack[-1], text, min(linked, len(text))))
                parts.clear()
            linked = 0

        at, end = 0, len(source)
        tokens_end = source.rfind(">") + 1  # no tag ends later, so none is looked for there
        lower: str | None = None
        last_close: dict[str, int] = {}
        open_at: dict[str, list[int]] = {}  # where the open elements of each name stand on the stack
        hidden_tag = ""

        def closed_after(name: str, place: int) -> bool:
            nonlocal lower
            if name not in last_close:
                lower = source.lower() if lower is None else lower
                last_close[name] = lower.rfind(f"</{name}")
            return last_close[name] >= place

        def deepest(names) -> int:
            return max((open_at[n][-1] for n in names if open_at.get(n)), default=-1)

        def pop_to(k: int) -> None:
            for node in reversed(stack[k:]):
                open_at[tags[node]].pop()
            del stack[k:]

        def beyond(name: str, place: int) -> int:
            shut = re.compile(f"</{name}(?=[\\s/>])[^>]*>", re.I).search(source, place)
            return shut.end() if shut else end

        while at < end:
            m = _TOKEN.search(source, at, tokens_end) if at < tokens_end else None
            text_end = m.start() if m else end
            if text_end > at:
                piece = source[at:text_end]
                if hidden and hidden_tag == "head" and piece.strip():
                    hidden = 0  # text belongs to the body, whose tag may be left out
                if not hidden:
                    parts.append(piece)
                    if in_link:
                        linked += len(piece.strip())
            if not m:
                break
            at = m.end()
            if m.group().startswith("<!--") and not m.group().endswith("-->"):
                break  # a comment without an end
            closing, name, rest = (m.group(1), m.group(2), m.group(3)) if m.group(2) else (m.group(4), m.group(5), m.group(6))
            if not name:
                continue
            name = name.lower()
            if hidden and hidden_tag == "head":
                if closing:
                    hidden = int(name != "head")
                    continue
                if name in RAW and name != "textarea":
                    at = beyond(name, at)
                    continue
                if name in IN_HEAD:
                    if name == "template" and closed_after(name, at):
                        at = beyond(name, at)
                    continue
                hidden = 0  # the first tag of the body closes the head
            elif hidden:
                if name == hidden_tag:
                    hidden += -1 if closing else (0 if rest.endswith("/") else 1)
                if not closed_after(hidden_tag, at):
                    hidden = 0
                continue
            if name in HIDDEN and not closing:
                if rest.endswith("/") and name == "svg":
                    continue
                if name in RAW:
                    at = beyond(name, at)
                elif name == "head" or closed_after(name, at):  # without an end tag nothing is hidden
                    hidden, hidden_tag = 1, name
                parts.append(" ")
                continue
            if name == "a":
                in_link = not closing
            if name in VOID:
                if name in ("br", "hr"):
                    parts.append(" ")
                    if name == "hr":
                        flush()
                continue
            if name not in BLOCKS:
                continue
            if closing:
                k = deepest((name,))
                if k > 0 and not (name in ("p", "li", "td", "th", "tr", "div") and deepest(("table", "article", "main")) > k):
                    flush()
                    pop_to(k)
                in_link = in_link and name not in ("p", "li", "div")
                continue
            flush()
            in_link = False
            if name == "html" or name == "body" and open_at.get("body"):
                continue
            if name in CLOSES_P and len(stack) > 1 and tags[stack[-1]] == "p":
                pop_to(len(stack) - 1)
            if name in SIBLINGS:
                shut, fence = SIBLINGS[name]
                k = deepest(shut)
                if k > 0 and k > deepest(fence):
                    pop_to(k)
            parent.append(stack[-1])
            tags.append(name)
            words.append(frozenset(w.lower() for v in _NAMED.findall(rest) for w in _PARTS.findall(v)) if "=" in rest else words[0])
            if not rest.endswith("/"):
                open_at.setdefault(name, []).append(len(stack))
                stack.append(len(parent) - 1)
            if name == "textarea":
                shut = re.compile("</textarea(?=[\\s/>])[^>]*>", re.I).search(source, at)
                at = shut.start() if shut else end
        flush()

    def features(self) -> np.ndarray:
        n = len(self.parent)
        x = np.zeros((n, N_FEATURES))
        x[:, 0] = 1
        base = 1 + len(TAG_GROUPS)
        for i, (t, ws) in enumerate(zip(self.tag, self.words)):
            x[i, 1 + _TAG_GROUP.get(t, 3)] = 1
            for w in ws:
                k = _WORD_GROUP.get(w)
                if k is not None:
                    x[i, base + k] = 1
        own, link, marks, kids = [0] * n, [0] * n, [0] * n, [0] * n
        for node, text, linked in self.runs:
            own[node] += len(text)
            link[node] += linked
            marks[node] += text.count(",") + text.count(". ") + text.endswith((".", "!", "?", ":"))
        whole, whole_link = own[:], link[:]
        for i in range(n - 1, 0, -1):
            p = self.parent[i]
            whole[p] += whole[i]
            whole_link[p] += whole_link[i]
            kids[p] += self.tag[i] == "p"
        at = base + len(WORD_GROUPS)
        w = np.array(whole, float)
        x[:, at] = np.log1p(own) / 5
        x[:, at + 1] = np.log1p(w) / 5
        x[:, at + 2] = np.array(whole_link) / np.maximum(1, w)
        x[:, at + 3] = np.minimum(5, marks) / 5
        x[:, at + 4] = w / max(1.0, w[0])
        x[:, at + 5] = np.minimum(5, kids) / 5
        return x


def _depths(parent: np.ndarray) -> list[np.ndarray]:
    """Node numbers by depth; parents come before their children in the numbering."""
    depth = np.zeros(len(parent), np.int64)
    for i, p in enumerate(parent.tolist()):
        if p >= 0:
            depth[i] = depth[p] + 1
    order = np.argsort(depth, kind="stable")
    return np.split(order, np.flatnonzero(np.diff(depth[order])) + 1)


def marginals(unary: np.ndarray, edge: np.ndarray, parent: np.ndarray, levels: list[np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray]:
    """P(content) of every node and P(parent label, own label) of every edge (root rows are zero), for a forest.

    ``unary`` is each node's log-potential of content against not; ``edge`` the 2 x 2 table of log-potentials.
    """
    n = len(unary)
    levels = _depths(parent) if levels is None else levels
    own = np.zeros((n, 2))
    own[:, 1] = unary
    up = own.copy()  # own potential and the messages of all children
    sent = np.zeros((n, 2))
    for nodes in levels[:0:-1]:
        sent[nodes] = np.logaddexp(edge[:, 0][None] + up[nodes, :1], edge[:, 1][None] + up[nodes, 1:])
        np.add.at(up, parent[nodes], sent[nodes])
    belief = up.copy()
    pair = np.zeros((n, 2, 2))
    for nodes in levels[1:]:
        without = belief[parent[nodes]] - sent[nodes]
        joint = without[:, :, None] + edge[None] + up[nodes][:, None, :]
        joint -= joint.max((1, 2), keepdims=True)
        p = np.exp(joint)
        p /= p.sum((1, 2), keepdims=True)
        pair[nodes] = p
        down = np.logaddexp(without[:, :1] + edge[0][None], without[:, 1:] + edge[1][None])
        belief[nodes] = up[nodes] + down
    return 1 / (1 + np.exp(np.clip(belief[:, 0] - belief[:, 1], -500, 500))), pair


def _stacked(pages: list[Page]) -> tuple[np.ndarray, np.ndarray, list[int]]:
    starts = np.cumsum([0, *(len(p.parent) for p in pages)]).tolist()
    x = np.concatenate([p.features() for p in pages])
    parent = np.concatenate([np.where(np.array(p.parent) < 0, -1, np.array(p.parent) + s) for p, s in zip(pages, starts)])
    return x, parent, starts


@dataclass(frozen=True)
class Model:
    weights: np.ndarray
    edge: np.ndarray

    def texts(self, sources: list[str | None]) -> list[str]:
        out = [""] * len(sources)
        filled = [i for i, s in enumerate(sources) if s]
        pages = [Page(sources[i]) for i in filled]
        if not pages:
            return out
        x, parent, starts = _stacked(pages)
        content, _ = marginals(x @ self.weights, self.edge, parent)
        for i, page, s in zip(filled, pages, starts):
            out[i] = "\n\n".join(t for node, t, _ in page.runs if content[s + node] >= 0.5)
        return out


def _filler(rng: random.Random, least: int, most: int) -> str:
    sentence = lambda: (" ".join("".join(rng.choice("abcdefghiklmnoprstuvwéü") for _ in range(rng.randint(1, 9))) for _ in range(rng.randint(3, 16)))).capitalize() + rng.choice((".", ".", "!", "?"))
    return " ".join(sentence() for _ in range(rng.randint(least, most)))


def labelled_page(rng: random.Random) -> str:
    """A generated page. Elements that are content carry the attribute ``data-main``."""
    pick = rng.choice
    t = lambda a=1, b=4: _filler(rng, a, b)
    short = lambda: " ".join(t(1, 1).split()[: rng.randint(1, 4)])
    links = lambda n: "".join(f'<li><a href="/{i}">{short()}</a></li>' for i in range(n))

    def named(tag: str, names: tuple[str, ...], inner: str, bare: float = 0.0) -> str:
        if rng.random() < bare:
            return f"<{tag}>{inner}</{tag}>"
        how = pick(("class", "id", "class"))
        return f'<{tag} {how}="{pick(names)}{pick(("", "", "-box", "-wrap", " clearfix"))}">{inner}</{tag}>'

    def menu() -> str:
        return pick((f"<nav><ul>{links(rng.randint(2, 9))}</ul></nav>", named("div", ("nav", "menu", "navbar", "breadcrumbs"), f"<ul>{links(rng.randint(2, 8))}</ul>"), named("ul", ("menu", "nav", "tabs"), links(rng.randint(2, 8)))))

    def advert() -> str:
        return named(pick(("div", "div", "aside", "section", "p")), ("ad", "ads", "advert", "banner", "promo", "sponsored"), pick((t(1, 2), f"<p>{t(1, 2)}</p>", f'<a href="/x">{t(1, 1)}</a>')))

    def notice() -> str:
        return named(pick(("div", "section", "aside", "dialog")), ("cookie-notice", "notice", "consent", "newsletter", "popup", "alert"), f"<p>{t(1, 3)}</p>" + pick(("", f"<button>{short()}</button>")))

    def share() -> str:
        return named(pick(("div", "ul")), ("share", "social", "related", "tags"), pick((t(1, 1), f'<a href="#">{short()}</a> <a href="#">{short()}</a>', links(3))))

    def form() -> str:
        return pick((f"<form><label>{short()}</label><input type=text><button>{short()}</button></form>", named("form", ("search", "login", "subscribe"), f"<p>{t(1, 1)}</p><label>{short()} <input></label><textarea>{t(1, 1)}</textarea>", 0.3)))

    def comments() -> str:
        one = lambda: named(pick(("div", "li", "article")), ("comment", "reply", "comment-body"), f"<p>{t(1, 4)}</p>")
        return named(pick(("section", "div")), ("comments", "discussion", "comment-list", "responses"), pick(("", f"<h3>{short()}</h3>")) + "".join(one() for _ in range(rng.randint(1, 5))))

    def paragraph() -> str:
        k = rng.random()
        if k < 0.72:
            inner = t(1, 7)
            if rng.random() < 0.2:
                inner = f"<b>{inner}" + pick(("</b>", "<br>", ""))
            if rng.random() < 0.15:
                inner += f' <a href="/y">{short()}</a>.'
            return f"<p data-main>{inner}" + pick(("</p>", "</p>", "</p>", ""))
        if k < 0.8:
            return f"<h{rng.randint(2, 4)} data-main>{short()}</h2>".replace("</h2>", "") + "</h2></h3></h4>"
        if k < 0.87:
            return "<ul data-main>" + "".join(f"<li data-main>{t(1, 2)}</li>" for _ in range(rng.randint(2, 5))) + "</ul>"
        if k < 0.92:
            return f"<blockquote data-main>{pick((t(1, 3), f'<p data-main>{t(1, 2)}</p>'))}</blockquote>"
        if k < 0.95:
            return f"<pre data-main>{t(1, 2)}</pre>"
        return "<table data-main>" + "".join(f"<tr data-main><td data-main>{short()}</td><td data-main>{t(1, 1)}</td></tr>" for _ in range(3)) + "</table>"

    body = [f"<h1 data-main>{short()} {short()}</h1>"] if rng.random() < 0.9 else []
    if rng.random() < 0.1:
        body = [f"<header data-main><h1 data-main>{short()}</h1></header>"]
    for _ in range(rng.randint(0, 9)):
        body.append(paragraph())
        if rng.random() < 0.12:
            body.append(pick((advert, share, notice, form, menu))())
    if len(body) < 2 or rng.random() < 0.05:
        body.append(f"<p data-main>{t(1, 3)}</p>")
    inner = "".join(body)
    shape = rng.random()
    if shape < 0.45:
        main = f"<article data-main>{inner}</article>"
    elif shape < 0.6:
        main = f"<main data-main>{pick((inner, f'<article data-main>{inner}</article>'))}</main>"
    else:
        main = named(pick(("div", "section")), ("content", "article-body", "post", "entry-content", "story", "main-text"), inner).replace(" ", " data-main ", 1)
    if rng.random() < 0.1:
        main = f"<div data-main>{inner}</div>"
    before = [f() for f in (menu, advert, notice, form, lambda: f"<header>{pick((short(), f'<h2>{short()}</h2><p>{t(1, 1)}</p>', ''))}{menu()}</header>") if rng.random() < 0.4]
    after = [f() for f in (comments, share, advert, lambda: f"<aside>{pick((t(1, 2), f'<h3>{short()}</h3><p>{t(1, 3)}</p>', f'<ul>{links(4)}</ul>'))}</aside>", lambda: named("div", ("sidebar", "side-rail", "widget"), f"<h3>{short()}</h3>" + pick((f"<p>{t(1, 3)}</p>", f"<ul>{links(4)}</ul>"))), form, notice) if rng.random() < 0.35]
    foot = pick((f"<footer>{t(1, 2)}</footer>", f"<footer><p>{t(1, 2)}</p><ul>{links(3)}</ul></footer>", named("div", ("footer", "copyright", "legal"), f"<p>{t(1, 2)}</p>"), ""))
    wrapped = "".join(before) + main + "".join(after) + foot
    if rng.random() < 0.3:
        wrapped = f'<div class="{pick(("wrapper", "container", "layout", "page"))}">{wrapped}</div>'
    return f"<html><head><title>{short()}</title></head><body>{wrapped}</body></html>"


_model: Model | None = None


def train(pages: int = 400, seed: int = 3, steps: int = 300) -> Model:
    """Weights of highest likelihood on generated labelled pages; the same on every run."""
    rng = random.Random(seed)
    read, truth = [], []
    for _ in range(pages):
        marked = labelled_page(rng)
        page = Page(marked)
        labels = []
        p = _Marked(marked)
        labels = p.marks
        read.append(page)
        truth.append(labels)
    x, parent, _ = _stacked(read)
    y = np.concatenate([np.array(t, float) for t in truth])
    levels = _depths(parent)
    child = np.flatnonzero(parent >= 0)
    seen = np.zeros((2, 2))
    np.add.at(seen, (y[parent[child]].astype(int), y[child].astype(int)), 1)
    w, edge = np.zeros(x.shape[1]), np.zeros((2, 2))
    state = [np.zeros(x.shape[1] + 4), np.zeros(x.shape[1] + 4)]
    for step in range(1, steps + 1):
        content, pair = marginals(x @ w, edge, parent, levels)
        g = np.concatenate([x.T @ (y - content) - 0.05 * w, (seen - pair.sum(0)).ravel() - 0.05 * edge.ravel()]) / len(y)
        state[0] = 0.9 * state[0] + 0.1 * g
        state[1] = 0.99 * state[1] + 0.01 * g * g
        move = 0.15 * (state[0] / (1 - 0.9**step)) / (np.sqrt(state[1] / (1 - 0.99**step)) + 1e-9)
        w += move[:-4]
        edge += move[-4:].reshape(2, 2)
    return Model(w, edge)


class _Marked(Page):
    """A page that remembers which nodes carry ``data-main``."""

    def __init__(self, source: str):
        # every block start tag in order, as the tree numbers its nodes; html and repeated body tags make none
        super().__init__(re.sub(r"<([a-z0-9]+)((?:(?!data-main)[^>])*?) data-main", r'<\1\2 id="datamainmark"', source))
        self.marks = [int("datamainmark" in ws) for ws in self.words]


def model() -> Model:
    global _model
    if _model is None:
        _model = train()
    return _model


EXTRACTED = "page_id long, url string, text string, n_chars long"


def extract(pages: DataFrame, use: Model | None = None) -> DataFrame:
    """(page_id, url, text, n_chars) of every row."""
    spark = pages.sparkSession
    runtime.ship(spark)
    runtime.bounded_batches(spark)
    use = use or model()

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts: list[str] = []
            sources = batch.column(2).to_pylist()
            for at in range(0, len(sources), 100):
                texts += use.texts(sources[at : at + 100])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.selectExpr("cast(page_id as long) page_id", "cast(url as string) url", "cast(html as string) html").mapInArrow(look, EXTRACTED)
