"""Main-text extraction by a recurrent block labeller.

A page is cut into leaf blocks: runs of text between block-level tags, with their tag path.
A bidirectional LSTM in numpy reads a vector for every block of the page in order (hashed
tag path with class and id words, hashed words, a few counts) and calls each block main
text or not with the whole page as context.  The main blocks, joined, are the article.

The network is trained here, on pages that a generator writes with known labels: articles
in many kinds of containers among menus, headers, footers, sidebars, notices, adverts,
forms and reader comments.  Training is deterministic, bounded (TRAIN_PAGES) and takes
seconds in one task; the weights (about 150 kB) are broadcast.

Defined cases: a null or empty page has an empty text; unclosed and misnested tags are
closed as browsers do for blocks; scripts, styles, comments and the head give no block, and
the head ends where something stands that may not stand in it; a quote in a tag opens a
value only after ``=``; an element without end tag hides the rest of the page only if it
holds raw text (script, style, title, textarea and the like); repeated rows are treated
alike; an empty table gives an empty result; extra columns are kept, but for those with an
output name, which are replaced.
"""

from __future__ import annotations

import html
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.llm import words as word_blocks

PATH_DIMS, WORD_DIMS, COUNTS = 320, 24, 8
INPUT = PATH_DIMS + WORD_DIMS + COUNTS
HIDDEN = 16
TRAIN_PAGES = 1200
EPOCHS = 16

# Element kinds.  RAW elements hold no tags, UNSEEN ones hold no text of the page.
RAW = frozenset("title script style textarea iframe noembed noframes xmp".split())
UNSEEN = RAW | frozenset("noscript template svg math object select canvas audio video".split())
HEAD = frozenset("head title meta link base script style noscript template".split())
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form head h1 h2 h3 h4 h5 h6 "
    "header hgroup hr html legend li main menu nav ol option p pre search section summary table tbody td tfoot th thead tr ul caption button label".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: An opening tag ends an open element of these kinds (the innermost block scope only).
ENDS = {
    "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"},
    "tbody": {"tr", "td", "th", "tbody", "thead"}, "thead": {"tr", "td", "th"}, "tfoot": {"tr", "td", "th", "tbody"},
}
_SCOPE = frozenset("ul ol dl table tbody thead tfoot select div article section main aside nav td th body".split())
_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[(.*?)(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)"
    r"|<(/?)([a-zA-Z][^\s/>]*)((?:[^>=]+|=\s*(?:\"[^\"]*\"|'[^']*')?)*)(?:>|\Z)", re.S
)
_MARKS = re.compile(r"""(?:^|[\s"'/])(class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s>]+)""", re.I)
_SPLIT = re.compile(r"[^a-z0-9]+")


class Scope:
    """An open element; its path is a chain, so that deep pages share what they have in common."""

    __slots__ = ("tag", "names", "up", "size", "_sums")

    def __init__(self, tag: str, names: tuple[str, ...], up: "Scope | None"):
        self.tag, self.names, self.up, self._sums = tag, names, up, None
        self.size = len(names) + (up.size if up else 0)

    def sums(self) -> np.ndarray:
        """Hashed words of the path, summed from the outermost element."""
        chain, scope = [], self
        while scope is not None and scope._sums is None:
            chain.append(scope)
            scope = scope.up
        total = scope._sums if scope is not None else np.zeros(PATH_DIMS, dtype=np.float32)
        for each in reversed(chain):
            total = total.copy()
            for word in each.names:
                if word not in ("html", "body"):
                    a, sa, b, sb = _path_slots(word)
                    total[a] += sa
                    total[b] += sb
            each._sums = total
        return total

    def words(self) -> tuple[str, ...]:
        found, scope = [], self
        while scope is not None:
            found.append(scope.names)
            scope = scope.up
        return tuple(w for names in reversed(found) for w in names)


@dataclass
class Leaf:
    text: str
    scope: Scope | None  # innermost open element
    linked: int  # characters inside links

    @property
    def path(self) -> tuple[str, ...]:
        """Words of the path, outermost first."""
        return self.scope.words() if self.scope else ()


def _names(tag: str, attributes: str) -> tuple[str, ...]:
    found = [tag]
    if attributes:
        for _, value in _MARKS.findall(attributes):
            found += ["." + w for w in _SPLIT.split(value.lower()) if w and not w.isdigit()]
    return tuple(found)


_ENDINGS: dict[str, re.Pattern] = {}


def _after(page: str, tag: str, at: int) -> int | None:
    """Place behind the end tag of a hidden element that opened before ``at``; None if there is none.

    Hidden elements that may hold others of their kind end with the last of them.
    """
    if tag not in _ENDINGS:
        _ENDINGS[tag] = re.compile(rf"<(/?){tag}(?=[\s/>]|\Z)[^>]*(?:>|\Z)", re.I | re.A)
    depth, first = 1, None
    for found in _ENDINGS[tag].finditer(page, at):
        if found[1]:
            first = found.end() if first is None else first
            depth -= 1
            if not depth:
                return found.end()
        elif tag not in RAW and not found[0].endswith("/>"):
            depth += 1
    return first


def leaves(page: str) -> list[Leaf]:
    """Leaf blocks in page order, references decoded and white space turned into single spaces."""
    out: list[Leaf] = []
    stack: list[Scope] = []
    count: Counter = Counter()
    endless: set[str] = set()  # hidden elements that no end tag follows
    text: list[str] = []
    linked = 0
    at = 0

    def flush() -> None:
        nonlocal linked
        if text:
            joined = " ".join("".join(text).split())
            if joined:
                out.append(Leaf(joined, stack[-1] if stack else None, linked))
            text.clear()
        linked = 0

    def cut(depth: int) -> None:
        for scope in stack[depth:]:
            count[scope.tag] -= 1
        del stack[depth:]

    def leave_head() -> None:
        if count["head"]:
            text.clear()
            cut(next(i for i, scope in enumerate(stack) if scope.tag == "head"))

    def add(raw: str) -> None:
        nonlocal linked
        if count["head"] and raw.strip():
            leave_head()
        piece = html.unescape(raw) if "&" in raw else raw
        text.append(piece)
        if count["a"]:
            linked += len(piece)

    def close(tags: set[str] | frozenset[str], scope: frozenset[str] = frozenset()) -> None:
        if not any(count[t] for t in tags):
            return
        for i in range(len(stack) - 1, -1, -1):
            if stack[i].tag in tags:
                return cut(i)
            if stack[i].tag in scope:
                return

    while True:
        token = _TOKEN.search(page, at)
        if token is None:
            add(page[at:])
            break
        if token.start() > at:
            add(page[at : token.start()])
        at = token.end()
        tag = token[3]
        if tag is None:
            if token[1] is not None:
                add(token[1])
            continue
        tag = tag.lower()
        if token[2]:
            if tag in BLOCK:
                flush()
            if tag == "br":
                text.append(" ")
            close({tag})
            continue
        if count["head"] and tag not in HEAD and tag != "html":
            leave_head()
        if tag == "br":
            text.append(" ")
            continue
        if tag in UNSEEN:
            if tag in RAW or not token[4].rstrip().endswith("/"):
                end = _after(page, tag, at) if tag not in endless else None
                if end is not None:
                    at = end
                elif tag in RAW:
                    break
                else:
                    endless.add(tag)
            text.append(" ")
            continue
        if tag in BLOCK:
            flush()
            close({"p"}, frozenset({"button", "td", "th", "table"}))
            if tag in ENDS:
                close(ENDS[tag], _SCOPE - ENDS[tag] - {tag})
            if tag in ("h1", "h2", "h3", "h4", "h5", "h6") and stack and stack[-1].tag in ("h1", "h2", "h3", "h4", "h5", "h6"):
                cut(len(stack) - 1)
        if tag not in VOID and not token[4].rstrip().endswith("/"):
            stack.append(Scope(tag, _names(tag, token[4]), stack[-1] if stack else None))
            count[tag] += 1
    flush()
    return out


_PATH_SLOTS: dict[str, tuple[int, float, int, float]] = {}


def _slot(word: str, size: int, seed: int = 0) -> tuple[int, float]:
    h = zlib.crc32(word.encode(), seed)
    return h % size, 1.0 if h & 0x40000000 else -1.0


def _path_slots(word: str) -> tuple[int, float, int, float]:
    """Two signed places for a path word, so that two words seldom look alike."""
    found = _PATH_SLOTS.get(word)
    if found is None:
        found = _slot(word, PATH_DIMS) + _slot(word, PATH_DIMS, 0x5EED)
        if len(_PATH_SLOTS) < 50_000:
            _PATH_SLOTS[word] = found
    return found


def page_vectors(blocks: list[Leaf]) -> np.ndarray:
    """[blocks, INPUT]: hashed path words, hashed words of the whole text, and a few counts."""
    x = np.zeros((len(blocks), INPUT), dtype=np.float32)
    n = len(blocks)
    if not n:
        return x
    at = 0
    counts = np.zeros(n, dtype=np.int64)
    for part in word_blocks.blocks(pa.array([leaf.text for leaf in blocks], type=pa.large_string()), lower=True):
        size = np.diff(part.word_at)
        row = np.repeat(np.arange(at, at + len(size)), size)
        slot, sign = (part.hashes % np.uint64(WORD_DIMS)).astype(np.int64), np.where(part.hashes >> np.uint64(63), 1.0, -1.0)
        sums = np.bincount(row * WORD_DIMS + slot, weights=sign, minlength=n * WORD_DIMS).reshape(n, WORD_DIMS)
        x[:, PATH_DIMS : PATH_DIMS + WORD_DIMS] += sums
        counts[at : at + len(size)] = size
        at += len(size)
    x[:, PATH_DIMS : PATH_DIMS + WORD_DIMS] /= np.maximum(32, counts)[:, None]
    for i, leaf in enumerate(blocks):
        if leaf.scope is not None:
            x[i, :PATH_DIMS] = leaf.scope.sums()
        size, some = len(leaf.text), int(counts[i])
        x[i, PATH_DIMS + WORD_DIMS :] = (
            min(1.0, np.log1p(some) / 4), leaf.linked / max(1, size), leaf.text[-1:] in (".", "!", "?", ":", ";"), some == 1,
            i / n, i == 0, (leaf.scope.size if leaf.scope else 0) / 10, "\u00a9" in leaf.text,
        )
    return x


class Labeller:
    """Bidirectional LSTM with a logistic output for every block."""

    def __init__(self, seed: int = 7):
        random = np.random.default_rng(seed)
        scale = 1 / np.sqrt(INPUT)
        self.w = {}
        for side in ("f", "b"):
            self.w["x" + side] = random.normal(0, scale, (INPUT, 4 * HIDDEN)).astype(np.float32)
            self.w["h" + side] = random.normal(0, 1 / np.sqrt(HIDDEN), (HIDDEN, 4 * HIDDEN)).astype(np.float32)
            bias = np.zeros(4 * HIDDEN, dtype=np.float32)
            bias[HIDDEN : 2 * HIDDEN] = 1
            self.w["b" + side] = bias
        self.w["out"] = random.normal(0, 0.3, 2 * HIDDEN).astype(np.float32)
        self.w["skip"] = random.normal(0, scale, INPUT).astype(np.float32)
        self.w["bias"] = np.zeros(1, dtype=np.float32)

    def _run(self, x: np.ndarray, mask: np.ndarray, side: str, keep: list | None) -> np.ndarray:
        steps, batch = x.shape[:2]
        inputs = x @ self.w["x" + side] + self.w["b" + side]
        h = np.zeros((batch, HIDDEN), dtype=np.float32)
        c = np.zeros_like(h)
        out = np.zeros((steps, batch, HIDDEN), dtype=np.float32)
        for t in range(steps) if side == "f" else range(steps - 1, -1, -1):
            z = inputs[t] + h @ self.w["h" + side]
            gates = 1 / (1 + np.exp(-z[:, : 3 * HIDDEN]))
            i, f, o = gates[:, :HIDDEN], gates[:, HIDDEN : 2 * HIDDEN], gates[:, 2 * HIDDEN :]
            g = np.tanh(z[:, 3 * HIDDEN :])
            m = mask[t][:, None]
            new = f * c + i * g
            squashed = np.tanh(new)
            if keep is not None:
                keep.append((t, i, f, o, g, c, squashed, h, m))
            c = np.where(m, new, c)
            h = np.where(m, o * squashed, h)
            out[t] = h
        return out

    def scores(self, x: np.ndarray, mask: np.ndarray) -> np.ndarray:
        """Log-odds [steps, batch] that a block is main text."""
        h = np.concatenate([self._run(x, mask, "f", None), self._run(x, mask, "b", None)], axis=2)
        return h @ self.w["out"] + x @ self.w["skip"] + self.w["bias"]

    def gradient(self, x: np.ndarray, mask: np.ndarray, y: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean cross-entropy of a batch and its gradient, by back-propagation through the steps."""
        kept: dict[str, list] = {"f": [], "b": []}
        h = np.concatenate([self._run(x, mask, side, kept[side]) for side in ("f", "b")], axis=2)
        z = h @ self.w["out"] + x @ self.w["skip"] + self.w["bias"]
        p = 1 / (1 + np.exp(-z))
        total = max(1, mask.sum())
        loss = float(-(np.log(np.where(y > 0, p, 1 - p) + 1e-7) * mask).sum() / total)
        dz = ((p - y) * mask / total).astype(np.float32)
        grad = {"out": np.einsum("tb,tbh->h", dz, h), "skip": np.einsum("tb,tbi->i", dz, x), "bias": np.array([dz.sum()], dtype=np.float32)}
        for k, side in enumerate(("f", "b")):
            dout = dz[:, :, None] * self.w["out"][k * HIDDEN : (k + 1) * HIDDEN]
            dh = np.zeros_like(dout[0])
            dc = np.zeros_like(dh)
            dinputs = np.zeros((*x.shape[:2], 4 * HIDDEN), dtype=np.float32)
            dhh = np.zeros_like(self.w["h" + side])
            for t, i, f, o, g, c, squashed, before, m in reversed(kept[side]):
                dh = dh + dout[t]
                dnew = np.where(m, dh * o * (1 - squashed**2) + dc, 0)
                gate = np.concatenate([dnew * g * i * (1 - i), dnew * c * f * (1 - f), np.where(m, dh * squashed * o * (1 - o), 0), dnew * i * (1 - g**2)], axis=1)
                dinputs[t] = gate
                dhh += before.T @ gate
                dc = np.where(m, dnew * f, dc)
                dh = np.where(m, gate @ self.w["h" + side].T, dh)
            flat = dinputs.reshape(-1, 4 * HIDDEN)
            grad["x" + side], grad["h" + side], grad["b" + side] = x.reshape(-1, INPUT).T @ flat, dhh, flat.sum(axis=0)
        return loss, grad

    def fit(self, pages: list[tuple[np.ndarray, np.ndarray]], epochs: int = EPOCHS, batch: int = 24, rate: float = 0.004, seed: int = 5) -> "Labeller":
        random = np.random.default_rng(seed)
        m = {k: np.zeros_like(v) for k, v in self.w.items()}
        v = {k: np.zeros_like(x) for k, x in self.w.items()}
        step = 0
        for epoch in range(epochs):
            order = random.permutation(len(pages))
            for k in range(0, len(order), batch):
                x, mask, y = padded([pages[j] for j in order[k : k + batch]])
                _, grad = self.gradient(x, mask, y)
                step += 1
                size = np.sqrt(sum(float((g**2).sum()) for g in grad.values()))
                for name, g in grad.items():
                    g = g * min(1.0, 1.0 / max(size, 1e-9)) + 1e-5 * self.w[name]
                    m[name] = 0.9 * m[name] + 0.1 * g
                    v[name] = 0.999 * v[name] + 0.001 * g * g
                    now = rate * (1 - epoch / (2 * epochs))
                    self.w[name] -= (now * (m[name] / (1 - 0.9**step)) / (np.sqrt(v[name] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
        return self


def padded(pages: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    steps = max(len(x) for x, _ in pages)
    x = np.zeros((steps, len(pages), INPUT), dtype=np.float32)
    mask, y = np.zeros((steps, len(pages)), dtype=bool), np.zeros((steps, len(pages)), dtype=np.float32)
    for j, (vectors, labels) in enumerate(pages):
        x[: len(vectors), j], mask[: len(vectors), j], y[: len(vectors), j] = vectors, True, labels
    return x, mask, y


# Names that page authors give to parts of a page.
MAIN_BOXES = [("article", ""), ("main", ""), ("div", "content"), ("div", "post"), ("div", "article"), ("div", "entry-content"), ("section", "story"), ("div", "article-body"), ("div", "post-content"), ("div", "main"), ("div", "text"), ("td", "content"), ("div", "body")]
SIDE_PARTS = {
    "nav": [("nav", ""), ("ul", "menu"), ("div", "nav"), ("div", "navbar"), ("ul", "breadcrumb"), ("div", "breadcrumbs"), ("nav", "toc"), ("div", "pagination"), ("nav", "main-menu"), ("div", "topnav")],
    "header": [("header", ""), ("div", "header"), ("div", "masthead"), ("header", "site-header"), ("div", "logo"), ("div", "banner")],
    "footer": [("footer", ""), ("div", "footer"), ("footer", "site-footer"), ("div", "copyright"), ("div", "legal")],
    "side": [("aside", ""), ("div", "sidebar"), ("aside", "sidebar"), ("div", "widget"), ("div", "related"), ("section", "recommended"), ("div", "tags"), ("div", "share"), ("div", "social"), ("ul", "social-links"), ("div", "author-box")],
    "notice": [("div", "cookie"), ("div", "cookie-notice"), ("div", "consent"), ("div", "alert"), ("div", "notice"), ("div", "newsletter"), ("div", "subscribe"), ("section", "signup"), ("div", "popup"), ("div", "modal"), ("dialog", ""), ("div", "gdpr")],
    "advert": [("div", "ad"), ("div", "ads"), ("div", "advert"), ("div", "advertisement"), ("div", "sponsored"), ("div", "promo"), ("aside", "ad"), ("div", "ad-banner"), ("section", "sponsor"), ("div", "promotion")],
    "form": [("form", ""), ("form", "search"), ("div", "login"), ("form", "contact"), ("div", "search-form"), ("form", "comment-form")],
    "comments": [("div", "comments"), ("section", "comments"), ("ol", "comment-list"), ("div", "comment"), ("section", "discussion"), ("div", "replies"), ("div", "responses"), ("ul", "reviews")],
}
_SYLLABLES = "an ar be ci de en er es fi ga he in ja ko la le mi no on or pa qu ra re sa so ta ti un va wi za ée ü ön".split()


def write_page(random: np.random.Generator) -> tuple[str, str]:
    """A page of known structure: its html, in which every main block starts with the mark \\x01."""

    style = random.choice(["plain", "plain", "plain", "plain", "plain", "upper", "marks", "bars", "long"])

    def words(low: int, high: int) -> str:
        n = random.integers(low, high + 1)
        made = "".join(" " if stop else _SYLLABLES[k] for k, stop in zip(random.integers(0, len(_SYLLABLES), 3 * n), np.arange(3 * n) % 3 == 2)).split()
        if style == "upper":
            made = [w.upper() + "!!" for w in made]
        elif style == "marks":
            made = [w + random.choice(["###", "&amp;&amp;", "$$$", "***"]) for w in made]
        return (" | " if style == "bars" else " ").join(made)

    def sentence(low: int = 4, high: int = 14) -> str:
        return words(low, high).capitalize() + random.choice([".", ".", ".", "!", "?"])

    def prose(low: int = 1, high: int = 5) -> str:
        return " ".join(sentence() for _ in range(random.integers(low, (high + 1) * (4 if style == "long" else 1))))

    def box(tag: str, name: str, inner: str) -> str:
        if name and random.random() < 0.15:
            name = name + " " + words(1, 1)
        attribute = f' {random.choice(["class", "class", "id"])}="{name}"' if name else ""
        return f"<{tag}{attribute}>{inner}</{tag}>"

    def links(mark: str = "") -> str:
        items = [f'<a href="/{words(1, 1)}">{mark}{words(1, 2)}</a>' for _ in range(random.integers(2, 8))]
        return "<ul>" + "".join(f"<li>{i}</li>" for i in items) + "</ul>" if random.random() < 0.7 else " | ".join(items)

    def part(kind: str) -> str:
        tag, name = SIDE_PARTS[kind][random.integers(len(SIDE_PARTS[kind]))]
        if kind == "nav":
            inner = links()
        elif kind == "header":
            inner = random.choice([words(1, 4), f"<h1>{words(1, 3)}</h1><p>{sentence()}</p>", links(), f"<span>{words(1, 2)}</span>{links()}"])
        elif kind == "footer":
            inner = random.choice([f"&copy; {words(1, 3)} &middot; {sentence()}", f"<p>{prose(1, 2)}</p>", links(), f"<p>&copy; {words(1, 2)}</p>{links()}"])
        elif kind == "form":
            inner = f"<label>{words(1, 2)}</label><input name=q><button>{words(1, 1)}</button>" + (f"<p>{sentence()}</p>" if random.random() < 0.4 else "")
        elif kind == "comments":
            inner = (f"<h3>{words(1, 2)}</h3>" if random.random() < 0.5 else "") + "".join(random.choice([f"<div class=comment><b>{words(1, 2)}</b><p>{prose(1, 4)}</p></div>", f"<li><p>{prose(1, 3)}</p></li>", f"<p>{prose(1, 4)}</p>"]) for _ in range(random.integers(1, 6)))
        else:
            inner = random.choice([sentence(), prose(1, 3), f"<p>{prose(1, 3)}</p>", f"<h3>{words(1, 4)}</h3><p>{prose(1, 2)}</p>", f"<h4>{words(1, 3)}</h4>{links()}", f"<p>{sentence()}</p><p>{sentence()}</p>"])
        return box(tag, name, inner)

    def inside() -> str:
        return part(random.choice(["advert", "advert", "side", "notice", "form", "nav", "comments", "footer"]))

    def main_block() -> str:
        roll = random.random()
        if roll < 0.72:
            text = prose(1, 7)
            if random.random() < 0.2:
                text = text.replace(" ", " <b>", 1) + "</b>"
            if random.random() < 0.2:
                text += f' <a href="/x">{words(1, 3)}</a> ' + sentence()
            return f"<p>\x01{text}" + ("</p>" if random.random() < 0.9 else "")
        if roll < 0.82:
            return f"<h{(n := random.integers(2, 5))}>\x01{words(1, 8)}</h{n}>"
        if roll < 0.9:
            return "<ul>" + "".join(f"<li>\x01{sentence(2, 10)}</li>" for _ in range(random.integers(1, 5))) + "</ul>"
        if roll < 0.95:
            return f"<blockquote>\x01{prose(1, 3)}</blockquote>"
        return f"<pre>\x01{words(3, 20)}</pre>"

    def article() -> str:
        tag, name = MAIN_BOXES[random.integers(len(MAIN_BOXES))]
        title = f"<h1>\x01{words(1, 9)}{random.choice(['', '.', ''])}</h1>" if random.random() < 0.85 else ""
        if title and random.random() < 0.15:
            title = f"<header>{title}</header>"
        blocks = [main_block() for _ in range(random.integers(1, 14))]
        if random.random() < 0.35:
            blocks.insert(random.integers(len(blocks) + 1), inside())
        if random.random() < 0.15:
            blocks.append(random.choice([part("footer"), part("side"), part("comments")]))
        inner = title + "".join(blocks)
        if random.random() < 0.2:
            inner = box("div", random.choice(["", "inner", "text", "body"]), inner)
        return box("div" if tag == "td" else tag, name, inner)

    kinds = ["nav", "header", "side", "notice", "advert", "form"]
    before = [part(random.choice(kinds, p=[0.35, 0.2, 0.1, 0.1, 0.15, 0.1])) for _ in range(random.integers(0, 4))]
    after = [part(random.choice(["side", "comments", "footer", "advert", "form", "nav"], p=[0.2, 0.2, 0.3, 0.1, 0.1, 0.1])) for _ in range(random.integers(0, 4))]
    body = "".join(before) + article() + "".join(after)
    if random.random() < 0.3:
        body = box("div", random.choice(["wrapper", "page", "container", "layout"]), body)
    return f"<!DOCTYPE html><html><head><title>{words(2, 6)}</title><style>p{{}}</style></head><body>{body}</body></html>"


def training_pages(count: int = TRAIN_PAGES, seed: int = 11) -> list[tuple[np.ndarray, np.ndarray]]:
    random = np.random.default_rng(seed)
    out = []
    while len(out) < count:
        found = leaves(write_page(random))
        labels = np.array(["\x01" in leaf.text for leaf in found], dtype=np.float32)
        for leaf in found:
            leaf.text = leaf.text.replace("\x01", "")
        if found:
            out.append((page_vectors(found), labels))
    return out


_TRAINED: list[Labeller] = []


def trained() -> Labeller:
    """The labeller, trained once in a process."""
    if not _TRAINED:
        _TRAINED.append(Labeller().fit(training_pages()))
    return _TRAINED[0]


def _weights(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for _ in batches:
        w = trained().w
        yield pa.RecordBatch.from_arrays([pa.array(sorted(w)), pa.array([w[k].tobytes() for k in sorted(w)], type=pa.binary())], names=["name", "w"])


def trained_by_task(spark: SparkSession) -> Labeller:
    """The labeller, trained in one small task: workers run single-threaded algebra, which suits matrices of this size."""
    if not _TRAINED:
        labeller = Labeller()
        for row in spark.range(0, 1, 1, 1).mapInArrow(word_blocks.releasing(_weights), "name string, w binary").collect():
            labeller.w[row.name] = np.frombuffer(row.w, dtype=np.float32).reshape(labeller.w[row.name].shape).copy()
        _TRAINED.append(labeller)
    return _TRAINED[0]


def label_pages(labeller: Labeller, pages: list[list[Leaf]], batch_blocks: int = 4096) -> list[np.ndarray]:
    """Main-text flags for the blocks of each page; pages of like length share a batch."""
    flags: list[np.ndarray] = [np.zeros(0, dtype=bool)] * len(pages)
    order = sorted((k for k in range(len(pages)) if pages[k]), key=lambda k: len(pages[k]))
    at = 0
    while at < len(order):
        take = max(1, batch_blocks // max(1, len(pages[order[at]])))
        group = order[at : at + take]
        while len(group) > 1 and len(group) * len(pages[group[-1]]) > 2 * batch_blocks:
            group = group[: len(group) // 2]
        at += len(group)
        vectors = [page_vectors(pages[k]) for k in group]
        x, mask, _ = padded([(v, np.zeros(len(v))) for v in vectors])
        z = labeller.scores(x, mask)
        for j, k in enumerate(group):
            flags[k] = z[: len(pages[k]), j] > 0
    return flags


_OUT = [pa.field("text", pa.string()), pa.field("n_blocks", pa.int32()), pa.field("n_main", pa.int32())]


def _extract_batches(shared, column: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        labeller = shared.value
        for batch in batches:
            kept = [c for c in batch.schema.names if c != column]
            schema = pa.schema([*(batch.schema.field(c) for c in kept), *_OUT])
            for low in range(0, batch.num_rows, 256):
                part = batch.slice(low, 256)
                pages = [leaves(p or "") for p in part.column(column).to_pylist()]
                flags = label_pages(labeller, pages)
                texts = [" ".join(leaf.text for leaf, f in zip(page, flag) if f) for page, flag in zip(pages, flags)]
                counts = [pa.array([len(p) for p in pages], type=pa.int32()), pa.array([int(f.sum()) for f in flags], type=pa.int32())]
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in kept), pa.array(texts, type=pa.string()), *counts], schema=schema)

    return run


def extract_text(pages: DataFrame, column: str = "html", labeller: Labeller | None = None) -> DataFrame:
    """Replace the html column by text, n_blocks and n_main; no shuffle, one row per page."""
    names = {f.name for f in _OUT}
    pages = pages.drop(*[c for c in pages.columns if c.lower() in names and c != column]).withColumn(column, F.col(column).cast("string"))
    shared = pages.sparkSession.sparkContext.broadcast(labeller or trained_by_task(pages.sparkSession))
    kinds = [f"`{f.name}` {f.dataType.simpleString()}" for f in pages.schema if f.name != column]
    return pages.mapInArrow(word_blocks.releasing(_extract_batches(shared, column)), ", ".join([*kinds, "text string", "n_blocks int", "n_main int"]))


def extract_pages(pages: DataFrame) -> DataFrame:
    found = extract_text(pages.select("page_id", "url", "html"))
    return found.select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))
