"""Main text of web pages by a recurrent block labeller.

A page is split in leaf blocks: runs of text between block-level tags. Each block becomes a vector
of the hashed tag path (tags with their class, id and role words), its hashed words and a few
shape figures. A bidirectional LSTM, in NumPy, reads the vectors of the whole page, so every block
is labelled in the context of the document. The labeller is trained here, on generated pages with
known parts (menus, headers, notices, adverts, forms, side bars, comments, footers around an
article) whose words are random, so that it learns from structure and cue words rather than from
any given text. Seeds are fixed: every process trains the same model.

Cases: a null or empty page gives an empty text; unclosed and misnested tags are closed the way
browsers do for paragraphs, list items and cells; a page cut off inside a tag, script or comment ends
there; where a quote inside a tag never closes, tags end at the next mark; parsing takes time in
proportion to the page, whatever it holds; a head ends at the first text or tag that cannot stand in it; formulas, drawings' words and
fallbacks are text like any other; blocks are never cut or dropped by length.
"""

from __future__ import annotations

import html
import random
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from fuzzyplace.llm.common import arrow_schema, bounded_batches, freed, type_of

#: Tags by their part in a page.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code del dfn em font i img ins kbd mark q s samp small span strike strong sub sup time tt u var wbr br".split())
#: Formulas, drawings and what stands in for them run on with the text around them.
INLINE |= frozenset("math mi mn mo ms mtext mrow mfrac msup msub msubsup msqrt mroot mover munder munderover mmultiscripts mprescripts mstyle mspace mpadded mphantom menclose semantics annotation".split())
INLINE |= frozenset("svg g path circle rect line polyline polygon ellipse use defs symbol text tspan textpath desc object canvas iframe noscript".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style template textarea title select".split())
#: Tags that can stand in a head; any other start tag, or text, ends it.
IN_HEAD = frozenset("base basefont bgsound html head link meta noframes noscript script style template title".split())
CLOSES = {"p": {"p"}, "li": {"li", "p"}, "dt": {"dt", "dd", "p"}, "dd": {"dt", "dd", "p"}, "tr": {"tr", "td", "th", "p"}, "td": {"td", "th", "p"}, "th": {"td", "th", "p"}, "option": {"option"}}
CLOSES |= {k: {"p"} for k in "address article aside blockquote div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main nav ol pre section table ul".split()}

_NAME = re.compile(r"[a-zA-Z][^\s/>]*")
_STOP = re.compile(r"""[>]|=\s*(["'])""")
_ATTR = re.compile(r"""\b(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
_SPLIT = re.compile(r"[^a-z]+")

PATH_SLOTS, WORD_SLOTS, FIGURES = 512, 1024, 6
PATH_DIM, WORD_DIM, HIDDEN = 16, 8, 16


class Path:
    """The words of the open tags around a block, outermost first: a tag's own words after those of its parent."""

    __slots__ = ("parent", "names", "length")

    def __init__(self, parent: Path | None = None, names: tuple[str, ...] = ()) -> None:
        self.parent, self.names, self.length = parent, names, (parent.length if parent else 0) + len(names)

    def __len__(self) -> int:
        return self.length

    def __iter__(self) -> Iterator[str]:
        chain, at = [], self
        while at is not None:
            chain.append(at.names)
            at = at.parent
        return (w for names in reversed(chain) for w in names)


@dataclass
class Block:
    path: Path
    text: str
    linked: int  # characters inside links


def _names(tag: str, rest: str) -> tuple[str, ...]:
    words = [tag]
    for m in _ATTR.finditer(rest):
        words += [f".{w}" for w in _SPLIT.split((m[2] or m[3] or m[4] or "").lower()) if w]
    return tuple(words)


class Tags:
    """Finds tags from left to right; what is not found once is not looked for again, so all steps together are linear."""

    def __init__(self, page: str) -> None:
        self.page, self.last = page, page.rfind(">")
        self.quoted = True
        self.missing: set[str] = set()

    def end(self, at: int) -> int:
        """The place of the mark that closes a tag whose inside starts here; quoted values may hold marks.

        Where a quote of a tag never closes, quotes mean nothing from there to the page's end.
        """
        start = at
        while self.quoted and (m := _STOP.search(self.page, at)):
            if not m[1]:
                return m.start()
            at = self.page.find(m[1], m.end()) + 1
            if not at:
                self.quoted = False
        return self.page.find(">", start)

    def closing(self, tag: str, at: int) -> int:
        """The place after the end tag of a raw element, or -1."""
        if tag in self.missing:
            return -1
        found = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(self.page, at)
        if found is None:
            self.missing.add(tag)
            return -1
        return found.end()

    def __iter__(self) -> Iterator[tuple[int, str, str, bool]]:
        """(start, tag in lower case, attributes, whether it ends an element) of tags; ``at`` is the place after each, and may be moved on.

        Comments and declarations come with an empty tag. A tag that the page's end cuts off ends the page.
        """
        page, self.at, look = self.page, 0, 0
        while (start := page.find("<", max(look, self.at))) >= 0:
            if page.startswith("<!--", start):
                end = page.find("-->", start + 4)
                self.at = len(page) if end < 0 else end + 3
                yield start, "", "", False
                continue
            mark = page[start + 1 : start + 2]
            name = _NAME.match(page, start + 2 if mark == "/" else start + 1)
            if name is None and mark not in ("!", "?"):
                look = start + 1
                continue
            if start > self.last or (end := page.find(">", start) if name is None else self.end(name.end())) < 0:
                self.at = len(page)
                yield start, "", "", False
                return
            self.at = end + 1
            yield (start, "", "", False) if name is None else (start, name[0].lower(), page[name.end() : end], mark == "/")


def blocks_of(page: str | None) -> list[Block]:
    """The leaf blocks of a page's body, in order."""
    page = page or ""
    out: list[Block] = []
    stack: list[tuple[str, Path]] = []
    places: dict[str, list[int]] = {}  # where each tag stands in the stack
    walls: list[int] = []  # where tags stand that are not inline
    texts: list[str] = []
    linked = at = head = 0
    root = Path()

    def cut(i: int) -> None:
        """Close all elements from a place of the stack on."""
        while len(stack) > i:
            places[stack.pop()[0]].pop()
        while walls and walls[-1] >= i:
            walls.pop()

    def flush() -> None:
        nonlocal linked
        if texts:
            if text := " ".join("".join(texts).split()):
                out.append(Block(stack[-1][1] if stack else root, text, min(linked, len(text))))
            texts.clear()
        linked = 0

    def body() -> None:
        """The head is over, closed or not."""
        nonlocal head
        head = 0
        if places.get("head"):
            cut(places["head"][0])

    def add(raw: str) -> None:
        nonlocal linked
        if head and raw.strip():
            body()
        if raw and not head:
            text = html.unescape(raw)
            texts.append(text)
            if places.get("a"):
                linked += len(text.strip())

    tags = Tags(page)
    for start, tag, rest, ends in tags:
        add(page[at:start])
        at = tags.at
        if not tag:
            continue
        if ends:
            if tag not in INLINE:
                flush()
            if tag == "head":
                head = 0
            held = places.get(tag)
            # An inline element ends inside its block only.
            if held and (tag not in INLINE or not walls or held[-1] > walls[-1]):
                cut(held[-1])
            continue
        if head and tag not in IN_HEAD:
            body()
        if tag == "br":
            texts.append(" ")
            continue
        if tag not in INLINE:
            flush()
            closed = CLOSES.get(tag, ())
            while walls and stack[walls[-1]][0] in closed:
                cut(walls[-1])
        if tag in RAW and not rest.endswith("/"):
            end = tags.closing(tag, at)
            if end >= 0 or tag != "select":  # an open list swallows nothing: its options are blocks
                at = tags.at = end if end >= 0 else len(page)
                continue
        if tag == "head":
            head = 1
        if tag not in VOID and not rest.endswith("/"):
            places.setdefault(tag, []).append(len(stack))
            if tag not in INLINE:
                walls.append(len(stack))
            stack.append((tag, Path(stack[-1][1] if stack else root, _names(tag, rest))))
    add(page[at:])
    flush()
    return out


@lru_cache(maxsize=100_000)
def _known_slot(word: str, slots: int) -> int:
    return zlib.crc32(word.encode()) % slots


def _slot(word: str, slots: int) -> int:
    """The slot of a word; only words of usual length are remembered."""
    return _known_slot(word, slots) if len(word) <= 40 else zlib.crc32(word.encode()) % slots


def featurise(blocks: list[Block]) -> tuple[list[tuple[int, ...]], np.ndarray]:
    """Word slots and shape figures of each block."""
    words, figures = [], np.zeros((len(blocks), FIGURES), np.float32)
    for i, b in enumerate(blocks):
        ws = b.text.lower().split()
        words.append(tuple({_slot(w.strip(".,:;!?()[]\"'"), WORD_SLOTS) for w in ws}))
        figures[i] = (np.log1p(len(ws)), b.linked / len(b.text), b.text[-1] in ".!?:;\"'", i / len(blocks), min(len(b.path), 20) / 10, sum(c.isupper() for c in b.text) / len(b.text))
    return words, figures


def path_slots(blocks: list[Block]) -> list[tuple[int, ...]]:
    """The slots of each block's path."""
    return [tuple(_slot(w, PATH_SLOTS) for w in b.path) for b in blocks]


def _flat(rows: list[tuple[int, ...]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Slots of all rows in a line, the row of each, and the weight of each (1 / root of the row's count)."""
    counts = np.array([len(r) for r in rows], np.int64)
    slots = np.array([s for r in rows for s in r], np.int64)
    return slots, np.repeat(np.arange(len(rows)), counts), np.repeat(1 / np.sqrt(np.maximum(counts, 1)), counts).astype(np.float32)[:, None]


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def _lstm(x: np.ndarray, mask: np.ndarray, wx: np.ndarray, wh: np.ndarray, b: np.ndarray, keep: list | None = None) -> np.ndarray:
    """Hidden states [time, rows, HIDDEN] for inputs [time, rows, dims]; masked steps carry the state on."""
    steps, rows, _ = x.shape
    h = c = np.zeros((rows, HIDDEN), np.float32)
    out = np.zeros((steps, rows, HIDDEN), np.float32)
    pre = x @ wx + b
    for t in range(steps):
        z = pre[t] + h @ wh
        i, f, o = _sigmoid(z[:, :HIDDEN]), _sigmoid(z[:, HIDDEN : 2 * HIDDEN]), _sigmoid(z[:, 2 * HIDDEN : 3 * HIDDEN])
        g = np.tanh(z[:, 3 * HIDDEN :])
        m = mask[t][:, None]
        c_new = f * c + i * g
        th = np.tanh(c_new)
        if keep is not None:
            keep.append((h, c, i, f, o, g, th, m))
        c = m * c_new + (1 - m) * c
        h = m * (o * th) + (1 - m) * h
        out[t] = h
    return out


def _lstm_back(x: np.ndarray, d_out: np.ndarray, keep: list, wx: np.ndarray, wh: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    d_wh, d_pre = np.zeros_like(wh), np.zeros((*x.shape[:2], 4 * HIDDEN), np.float32)
    dh_next = dc_next = np.zeros((x.shape[1], HIDDEN), np.float32)
    for t in range(x.shape[0] - 1, -1, -1):
        h, c, i, f, o, g, th, m = keep[t]
        dh = d_out[t] + dh_next
        dc = m * dc_next + m * dh * o * (1 - th * th)
        dz = np.concatenate([dc * g * i * (1 - i), dc * c * f * (1 - f), m * dh * th * o * (1 - o), dc * i * (1 - g * g)], axis=1)
        d_pre[t] = dz
        d_wh += h.T @ dz
        dh_next = dz @ wh.T + (1 - m) * dh
        dc_next = dc * f + (1 - m) * dc_next
    flat = d_pre.reshape(-1, 4 * HIDDEN)
    return x.reshape(-1, x.shape[2]).T @ flat, d_wh, flat.sum(axis=0), (d_pre @ wx.T)


class Labeller:
    """Weights of the labeller: slot vectors, two LSTM directions, and the output layer."""

    def __init__(self, seed: int = 7) -> None:
        rng, dims = np.random.default_rng(seed), PATH_DIM + WORD_DIM + FIGURES
        draw = lambda *shape: (rng.standard_normal(shape) / np.sqrt(shape[0] if shape[0] < 100 else 4)).astype(np.float32)
        self.w = {"path": draw(PATH_SLOTS, PATH_DIM), "word": draw(WORD_SLOTS, WORD_DIM) * 0.3, "out": draw(2 * HIDDEN + dims, 1), "bias": np.zeros(1, np.float32)}
        for side in ("f", "b"):
            self.w |= {f"{side}x": draw(dims, 4 * HIDDEN), f"{side}h": draw(HIDDEN, 4 * HIDDEN), f"{side}0": np.zeros(4 * HIDDEN, np.float32)}

    def _run(self, path: np.ndarray, word: np.ndarray, figures: np.ndarray, mask: np.ndarray, keeps: tuple[list, list] | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        w = self.w
        x = np.concatenate([path, word, figures], axis=2)
        ahead = _lstm(x, mask, w["fx"], w["fh"], w["f0"], keeps and keeps[0])
        back = _lstm(x[::-1], mask[::-1], w["bx"], w["bh"], w["b0"], keeps and keeps[1])[::-1]
        top = np.concatenate([ahead, back, x], axis=2)
        return _sigmoid(top @ w["out"] + w["bias"])[:, :, 0], top, x

    def _embed(self, name: str, rows: list[tuple[int, ...]]) -> np.ndarray:
        slots, at, weight = _flat(rows)
        out = np.zeros((len(rows), self.w[name].shape[1]), np.float32)
        np.add.at(out, at, self.w[name][slots] * weight)
        return out

    def _embed_paths(self, blocks: list[Block]) -> np.ndarray:
        """The same for paths, from the sums of the paths they go on from: each tag is looked at once."""
        table, sums = self.w["path"], {None: np.zeros(PATH_DIM, np.float32)}
        out = np.zeros((len(blocks), PATH_DIM), np.float32)
        for i, b in enumerate(blocks):
            chain, at = [], b.path
            while at not in sums:
                chain.append(at)
                at = at.parent
            total = sums[at]
            for at in reversed(chain):
                total = sums[at] = total + table[[_slot(w, PATH_SLOTS) for w in at.names]].sum(axis=0) if at.names else total
            out[i] = total / np.sqrt(max(len(b.path), 1))
        return out

    def label(self, pages: list[list[Block]]) -> list[np.ndarray]:
        """For each page, the probability of every block to be main text."""
        out: list[np.ndarray] = [np.zeros(0, np.float32)] * len(pages)
        order = sorted((i for i in range(len(pages)) if pages[i]), key=lambda i: len(pages[i]))
        group: list[int] = []
        for n, i in enumerate(order):
            group.append(i)
            longest = len(pages[i])
            following = len(pages[order[n + 1]]) if n + 1 < len(order) else 0
            if following and len(group) < 128 and following * (len(group) + 1) <= 8_192:
                continue
            shape = (longest, len(group))
            path, word = np.zeros((*shape, PATH_DIM), np.float32), np.zeros((*shape, WORD_DIM), np.float32)
            figures, mask = np.zeros((*shape, FIGURES), np.float32), np.zeros(shape, np.float32)
            for k, j in enumerate(group):
                q, f = featurise(pages[j])
                path[: len(q), k], word[: len(q), k], figures[: len(f), k], mask[: len(f), k] = self._embed_paths(pages[j]), self._embed("word", q), f, 1
            scores, _, _ = self._run(path, word, figures, mask)
            for k, j in enumerate(group):
                out[j] = scores[: len(pages[j]), k]
            group = []
        return out

    def fit(self, pages: list[tuple[list[Block], list[int]]], epochs: int, batch: int, rate: float, seed: int) -> None:
        """Adam on the cross-entropy of all blocks."""
        rng, m, v, step = np.random.default_rng(seed), {}, {}, 0
        made = [(path_slots(blocks), *featurise(blocks), np.array(labels, np.float32)) for blocks, labels in pages]
        for _ in range(epochs):
            order = np.argsort([len(made[i][3]) + rng.random() * 6 for i in range(len(made))])
            groups = [order[i : i + batch] for i in range(0, len(order), batch)]
            for g in rng.permutation(len(groups)):
                chosen = [made[i] for i in groups[g]]
                steps, rows = max(len(c[3]) for c in chosen), len(chosen)
                path, word = np.zeros((steps, rows, PATH_DIM), np.float32), np.zeros((steps, rows, WORD_DIM), np.float32)
                figures, mask, y = np.zeros((steps, rows, FIGURES), np.float32), np.zeros((steps, rows), np.float32), np.zeros((steps, rows), np.float32)
                for k, (p, q, f, lab) in enumerate(chosen):
                    n = len(lab)
                    path[:n, k], word[:n, k], figures[:n, k], mask[:n, k], y[:n, k] = self._embed("path", p), self._embed("word", q), f, 1, lab
                keeps: tuple[list, list] = ([], [])
                score, top, x = self._run(path, word, figures, mask, keeps)
                d = ((score - y) * mask / mask.sum())[:, :, None].astype(np.float32)
                d_top = d @ self.w["out"].T
                grads = {"out": top.reshape(-1, top.shape[2]).T @ d.reshape(-1, 1), "bias": d.sum(axis=(0, 1))}
                grads["fx"], grads["fh"], grads["f0"], dxf = _lstm_back(x, d_top[:, :, :HIDDEN], keeps[0], self.w["fx"], self.w["fh"])
                grads["bx"], grads["bh"], grads["b0"], dxb = _lstm_back(x[::-1], d_top[::-1, :, HIDDEN : 2 * HIDDEN], keeps[1], self.w["bx"], self.w["bh"])
                dx = dxf + dxb[::-1] + d_top[:, :, 2 * HIDDEN :]
                parts = (("path", 0, slice(0, PATH_DIM)), ("word", 1, slice(PATH_DIM, PATH_DIM + WORD_DIM)))
                for name, which, dims in parts:
                    grads[name] = np.zeros_like(self.w[name])
                    for k, c in enumerate(chosen):
                        slots, at, weight = _flat(c[which])
                        np.add.at(grads[name], slots, dx[at, k, dims] * weight)
                step += 1
                for name, grad in grads.items():
                    m[name] = 0.9 * m.get(name, 0) + 0.1 * grad
                    v[name] = 0.999 * v.get(name, 0) + 0.001 * grad * grad
                    self.w[name] = (self.w[name] - rate * (m[name] / (1 - 0.9**step)) / (np.sqrt(v[name] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)


#: How generated pages name their parts.
PARTS = {
    "menu": (("nav", ""), ("nav", "menu"), ("div", "menu"), ("div", "navbar"), ("ul", "nav"), ("div", "navigation"), ("div", "breadcrumb"), ("nav", "main-nav"), ("div", "topnav"), ("ul", "menu")),
    "header": (("header", ""), ("div", "header"), ("header", "site-header"), ("div", "masthead"), ("div", "banner"), ("div", "top-bar")),
    "footer": (("footer", ""), ("div", "footer"), ("footer", "site-footer"), ("div", "copyright"), ("div", "bottom")),
    "aside": (("aside", ""), ("div", "sidebar"), ("aside", "sidebar"), ("div", "related"), ("section", "widget"), ("div", "widget"), ("div", "recommended"), ("aside", "promo"), ("div", "side-column"), ("div", "popular")),
    "notice": (("div", "cookie-notice"), ("div", "cookie-banner"), ("div", "notice"), ("div", "consent"), ("section", "gdpr"), ("div", "alert"), ("div", "modal"), ("div", "popup"), ("div", "cookie"), ("div", "newsletter")),
    "advert": (("div", "ad"), ("div", "ads"), ("div", "advert"), ("div", "advertisement"), ("div", "sponsored"), ("aside", "ad"), ("section", "promo"), ("div", "sponsor"), ("div", "banner-ad"), ("div", "promotion")),
    "form": (("form", ""), ("form", "search"), ("form", "subscribe"), ("form", "login"), ("div", "search-box"), ("form", "signup"), ("form", "contact-form")),
    "comments": (("section", "comments"), ("div", "comments"), ("div", "comment-list"), ("ol", "comments"), ("div", "comment"), ("div", "disqus"), ("div", "responses"), ("section", "replies"), ("div", "reader-comments"), ("div", "discussion")),
    "share": (("div", "share"), ("ul", "social"), ("div", "share-buttons"), ("div", "tags"), ("div", "social-links")),
}
MAIN = (("article", ""), ("article", "post"), ("main", ""), ("div", "content"), ("div", "article-body"), ("div", "entry-content"), ("div", "post-content"), ("section", "story"), ("div", "main-content"), ("div", "post"), ("article", "entry"), ("div", "article"))
CUES = {
    "menu": "home about contact products news login blog".split(), "header": "welcome search menu login home".split(), "footer": "copyright © rights reserved privacy terms policy".split(),
    "aside": "related popular read more latest trending".split(), "notice": "cookies accept we use privacy consent policy".split(), "advert": "advertisement sponsored buy now offer sale".split(),
    "form": "email name submit search subscribe password".split(), "comments": "reply says posted comment ago like".split(), "share": "share tweet facebook print tags".split(),
}


def generated_pages(count: int, seed: int) -> Iterator[tuple[str, list[str]]]:
    """Pages with their main text's blocks, in many layouts; all words but the cues are random."""
    rng = random.Random(seed)
    pick = rng.choice
    letters = "aaeeiioouubcdfghklmnprstvwyéüñ"

    def words(n: int) -> list[str]:
        return ["".join(rng.choices(letters, k=rng.randint(1, 9))) for _ in range(n)]

    def sentence(low: int, high: int) -> str:
        return (" ".join(words(rng.randint(low, high - 1))) + pick((".", ".", "!", "?"))).capitalize()

    def prose() -> str:
        """A paragraph; sometimes shouted, marked up with signs, or the same again and again."""
        text = " ".join(sentence(2, 18) for _ in range(rng.randint(1, 6))) if rng.random() < 0.85 else sentence(1, 5)
        kind = rng.random()
        if kind < 0.06:
            return text.upper()
        if kind < 0.14:
            return " ".join(w + pick(("###", "***", "$$$", "%%%", "!!", " |")) for w in text.split())
        if kind < 0.2:
            return " ".join([sentence(1, 4) if rng.random() < 0.5 else pick(words(1))] * rng.randint(2, 40))
        return text

    def opened(tag: str, name: str) -> str:
        extra = f" {pick(words(1))}" if rng.random() < 0.15 else ""
        key = "id" if rng.random() < 0.25 else "class"
        return f'<{tag} {key}="{name}{extra}">' if name or extra else f"<{tag}>"

    def part(kind: str) -> str:
        tag, name = pick(PARTS[kind])
        inner, some = [], rng.randint(1, 6)
        for _ in range(some):
            text = " ".join(words(rng.randint(1, 3))) if kind in ("menu", "share", "form") else sentence(1, 14) if rng.random() < 0.6 else prose()
            if rng.random() < 0.4:
                text = f"{pick(CUES[kind])} {text}" if rng.random() < 0.5 else " ".join(pick(CUES[kind]) for _ in range(2))
            if kind in ("menu", "share") or rng.random() < 0.2:
                text = f'<a href="/{pick(words(1))}">{text}</a>'
            wrap = "li" if tag in ("ul", "ol") or (kind == "menu" and rng.random() < 0.6) else pick(("p", "div", "", "span", "p", "h3")) if kind != "form" else pick(("label", "button", "p", "div"))
            inner.append(f"<{wrap}>{text}</{wrap}>" if wrap else f"{text}")
            if not wrap:
                break
        body = "".join(inner)
        return f"{opened(tag, name)}{'<ul>' + body + '</ul>' if '<li>' in body and tag not in ('ul', 'ol') else body}</{tag}>"

    for _ in range(count):
        gold: list[str] = []

        def block(gold: list[str] = gold) -> str:
            tag = pick(("p",) * 9 + ("h2", "h3", "li", "blockquote", "div", "pre", "td"))
            text = prose() if tag not in ("h2", "h3") else sentence(2, 8)
            gold.append(" ".join(text.split()))
            shown = text
            if rng.random() < 0.2:
                shown = f"<b>{shown}" + ("</b>" if rng.random() < 0.6 else "")
            elif rng.random() < 0.15:
                shown = f'<a href="/x">{shown}</a>' if rng.random() < 0.3 else f"<em>{shown}</em>"
            if tag == "li":
                return f"<ul><li>{shown}</li></ul>"
            if tag == "td":
                return f"<table><tr><td>{shown}</td></tr></table>"
            return f"<{tag}>{shown}" + (f"</{tag}>" if tag != "p" or rng.random() < 0.85 else "<br>")

        front = [k for k in ("notice", "header", "menu", "advert", "form", "aside") if rng.random() < (0.7 if k == "menu" else 0.35)]
        back = [k for k in ("share", "aside", "comments", "form", "advert", "notice", "footer") if rng.random() < (0.8 if k == "footer" else 0.3)]
        if rng.random() < 0.3:
            rng.shuffle(front)
        tag, name = pick(MAIN)
        main = [opened(tag, name)]
        if rng.random() < 0.75:
            title = sentence(2, 10)
            gold.append(title)
            main.append(f"<h1>{title}</h1>" if rng.random() < 0.8 else f"<header><h1>{title}</h1></header>")
        for _ in range(rng.randint(1, 13) if rng.random() < 0.93 else rng.randint(20, 70)):
            if rng.random() < 0.07:
                main.append(part(pick(("advert", "aside", "share", "form", "notice"))))
            main.append(block())
        if rng.random() < 0.15:
            main.append(part("comments"))
        main.append(f"</{tag}>")
        pre, post = "".join(map(part, front)), "".join(map(part, back))
        outer = pick(("", "", "<div>", '<div class="wrapper">', '<div id="page">', '<div class="container">'))
        close = "</div>" if outer else ""
        cut = rng.random() < 0.1
        yield f"<html><head><title>{sentence(1, 6)}</title></head><body>{outer}{pre}{''.join(main)}{post}{close}" + ("" if cut else "</body></html>"), gold


def training_set(count: int, seed: int) -> list[tuple[list[Block], list[int]]]:
    out = []
    for page, gold in generated_pages(count, seed):
        blocks, labels, k = blocks_of(page), [], 0
        for b in blocks:
            hit = k < len(gold) and b.text == gold[k]
            labels.append(int(hit))
            k += hit
        if k == len(gold):
            out.append((blocks, labels))
    return out


@lru_cache(maxsize=2)
def trained(pages: int = 900, epochs: int = 7, seed: int = 11) -> Labeller:
    """The labeller, trained on that many generated pages."""
    model = Labeller()
    model.fit(training_set(pages, seed), epochs, batch=24, rate=0.01, seed=seed)
    return model


def main_text(blocks: list[Block], scores: np.ndarray) -> str:
    return "\n".join(b.text for b, s in zip(blocks, scores, strict=True) if s >= 0.5)


def extract(pages: DataFrame, id_col: str = "page_id", html_col: str = "html", url_col: str = "url", model: Labeller | None = None) -> DataFrame:
    """(id, url, text, n_chars, blocks, main_blocks) of every page."""
    shipped = pages.sparkSession.sparkContext.broadcast((model or trained()).w)
    names = f"id {type_of(pages, id_col)}, url string, text string, n_chars long, blocks int, main_blocks int"
    schema = arrow_schema(names)
    bounded_batches(pages.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        labeller = Labeller()
        labeller.w = shipped.value
        for batch in batches:
            for start in range(0, batch.num_rows, 512):
                ids, urls, pages_ = (c.to_pylist() for c in batch.slice(start, 512).columns)
                parts = [blocks_of(p) for p in pages_]
                scores = labeller.label(parts)
                texts = [main_text(b, s) for b, s in zip(parts, scores, strict=True)]
                columns = [ids, urls, texts, map(len, texts), map(len, parts), (int((s >= 0.5).sum()) for s in scores)]
                yield pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)
        freed()

    out = pages.selectExpr(f"`{id_col}` as id", f"cast(`{url_col}` as string) url", f"cast(`{html_col}` as string) html").mapInArrow(run, names)
    return out.withColumnsRenamed({"id": id_col, "url": url_col})
