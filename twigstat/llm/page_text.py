"""Main text of web pages: gradient-boosted trees over DOM-node features.

A page becomes its tree of block elements (inline elements belong to the block around them).
Each block gets features: size and link density of its subtree, its tag and attribute tokens,
depth, and statistics of its siblings; a boosted model says how likely the block holds main
text. Decoding goes down the tree: a dropped block takes everything below it with it, and the
cheapest such choice for the whole tree is taken, so no block is kept inside a dropped one.

The model is trained on generated layouts (``layouts``), with a fixed seed and size, on the
driver; pages are one narrow pass, and one page is the only state.
"""

from __future__ import annotations

import html
import math
import random
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigstat.llm import common

# HTML element classes.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe xmp noembed noframes".split())
SKIPPED = frozenset("head script style textarea title noscript template iframe svg math object audio video canvas select option button datalist xmp noembed noframes".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var br wbr img".split())
CLOSES_P = frozenset("address article aside blockquote center details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
SAME = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
HOLDS = frozenset("ul ol dl table select menu body html".split())

OPENS = re.compile(r"<(?:(/?)([a-zA-Z][^\s/>]*)|!--|[!?])")
#: The rest of a tag; a quote that is never closed is a letter like others.
INSIDE = re.compile(r"""((?:[^>=]++|=\s*+(?:"[^"]*"|'[^']*')?+)*+)>""")
ATTRIBUTE = re.compile(r"""(?:^|\s)(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.IGNORECASE)
CUT = re.compile(r"[^a-z]+")
ENDS = {tag: re.compile(rf"</{tag}", re.IGNORECASE) for tag in RAW}

GOOD = frozenset("article content main post entry story text body blog page prose description chapter".split())
BAD = {
    w: i
    for i, words in enumerate(
        (
            "nav menu navbar breadcrumb breadcrumbs navigation topbar toc tabs pagination pager",
            "footer header masthead banner copyright legal colophon",
            "sidebar side aside related recommended widget rail more links tags share social follow",
            "ad ads advert advertisement adsense promo sponsor sponsored promoted",
            "comment comments reply replies respond discussion disqus feedback reviews",
            "notice cookie cookies consent alert modal popup overlay warning gdpr message",
            "form login signup subscribe newsletter search contact register",
        )
    )
    for w in words.split()
}
TAGS = ("p", "article", "div", "section", "main", "nav", "header", "footer", "aside", "form", "ul", "ol", "li", "table", "h1", "h2", "h3", "blockquote", "pre", "body", "html", "figure", "dl")
_TAG = {t: i for i, t in enumerate(TAGS)}


@dataclass
class Block:
    tag: str
    parent: int
    depth: int
    tokens: list[str]
    order: int
    children: int = 0
    text: int = 0
    linked: int = 0
    commas: int = 0
    below: int = 0


def parse(page: str) -> tuple[list[Block], list[tuple[int, str]]]:
    """The block tree of a page, and its text in order as (block, piece); ``""`` ends a run of text.

    Broken markup is read as browsers do: a block start closes an open paragraph, an item closes
    the item before it, end tags that match nothing are ignored, open elements end with the page,
    and so do a comment and a tag that are not closed. Time grows with the page's length.
    """
    blocks = [Block("#page", -1, 0, [], 0)]
    pieces: list[tuple[int, str]] = []
    stack: list[tuple[str, int, int]] = [("#page", 0, 0)]  # tag, block, links around
    at, size, hidden = 0, len(page), 0
    standing: Counter[str] = Counter()  # open elements by tag

    def text(raw: str) -> None:
        if raw and not hidden:
            _, block, links = stack[-1]
            pieces.append((block, raw))
            n = len(raw) - raw.count(" ")
            blocks[block].text += n
            if links:
                blocks[block].linked += n
            blocks[block].commas += raw.count(",") + raw.count(".")

    def close(upto: int) -> None:
        nonlocal hidden
        while len(stack) > upto:
            tag, block, _ = stack.pop()
            standing[tag] -= 1
            if tag in SKIPPED:
                hidden -= 1
            elif tag not in INLINE:
                pieces.append((block, ""))

    while at < size:
        m = OPENS.search(page, at)
        if not m:
            text(page[at:])
            break
        text(page[at : m.start()])
        if not m[2]:
            end = page.find("-->" if m[0] == "<!--" else ">", m.end())
            at = size if end < 0 else end + (3 if m[0] == "<!--" else 1)
            continue
        inside = INSIDE.match(page, m.end())
        if not inside:
            break
        at = inside.end()
        tag = m[2].lower()
        if m[1]:
            for k in range(len(stack) - 1, 0, -1) if standing[tag] else ():
                if stack[k][0] == tag:
                    close(k)
                    break
                if tag in INLINE and stack[k][0] not in INLINE:
                    break
            continue
        if tag in CLOSES_P:
            for k in range(len(stack) - 1, 0, -1) if standing["p"] else ():
                if stack[k][0] == "p":
                    close(k)
                    break
                if stack[k][0] not in INLINE:
                    break
        elif tag in SAME:
            for k in range(len(stack) - 1, 0, -1) if any(standing[t] for t in SAME[tag]) else ():
                if stack[k][0] in SAME[tag]:
                    close(k)
                    break
                if stack[k][0] in HOLDS:
                    break
        _, block, links = stack[-1]
        if tag in VOID:
            if not hidden:
                pieces.append((block, " " if tag == "br" or tag in INLINE else ""))
            continue
        if tag in RAW:
            end = ENDS[tag].search(page, at)
            at = page.find(">", end.end()) + 1 or size if end else size
            continue
        if inside[1].rstrip().endswith("/") and tag not in INLINE and tag not in CLOSES_P:
            continue
        if tag in SKIPPED:
            hidden += 1
        elif tag not in INLINE and not hidden:
            pieces.append((block, ""))
            blocks[block].children += 1
            words = [w for a in ATTRIBUTE.findall(inside[1]) for w in CUT.split(max(a).lower()) if w] if inside[1] else []
            blocks.append(Block(tag, block, blocks[block].depth + 1, words, blocks[block].children))
            block = len(blocks) - 1
        stack.append((tag, block, links + (tag == "a")))
        standing[tag] += 1
    close(1)
    return blocks, pieces


def features(blocks: list[Block]) -> np.ndarray:
    """One row for each block."""
    n = len(blocks)
    total, linked, commas = [b.text for b in blocks], [b.linked for b in blocks], [b.commas for b in blocks]
    below, items, prose = [0] * n, [b.tag == "li" for b in blocks], [b.text if b.tag in ("p", "pre", "blockquote") else 0 for b in blocks]
    kinds: dict[tuple[int, str], int] = {}
    for i in range(n - 1, 0, -1):
        b = blocks[i]
        p = b.parent
        total[p] += total[i]
        linked[p] += linked[i]
        commas[p] += commas[i]
        below[p] += below[i] + 1
        items[p] += items[i]
        prose[p] += prose[i]
        kinds[p, b.tag] = kinds.get((p, b.tag), 0) + 1
    page = max(total[0], 1)
    rows = np.zeros((n, 13 + 2 * 8 + len(TAGS)))
    inherited = [[0] * 8 for _ in range(n)]
    for i, b in enumerate(blocks):
        p = max(b.parent, 0)
        own = [0] * 8
        for w in b.tokens:
            if w in GOOD:
                own[7] += 1
            elif w in BAD:
                own[BAD[w]] += 1
        row = rows[i]
        size = max(total[i], 1)
        row[:13] = (
            math.log1p(total[i]), total[i] / page, linked[i] / size, below[i] / size * 100, commas[i] / size * 100, b.depth, prose[i] / size,
            blocks[p].children, b.order / max(blocks[p].children, 1), kinds.get((p, b.tag), 1), items[i] / (below[i] + 1), total[i] / max(total[p], 1), linked[i],
        )
        row[13:21] = own
        if i:
            inherited[i] = [x + y for x, y in zip(inherited[p], own, strict=True)]
        row[21:29] = inherited[i]
        if b.tag in _TAG:
            row[29 + _TAG[b.tag]] = 1
    return rows


@dataclass(frozen=True)
class Boosted:
    """Trees of fixed depth: split feature and threshold of every inner node, value of every leaf."""

    start: float
    feature: np.ndarray
    threshold: np.ndarray
    value: np.ndarray

    def probability(self, rows: np.ndarray) -> np.ndarray:
        score = np.full(len(rows), self.start)
        every = np.arange(len(rows))
        depth = int(np.log2(self.value.shape[1]))
        for f, t, v in zip(self.feature, self.threshold, self.value, strict=True):
            at = np.zeros(len(rows), np.int64)
            for _ in range(depth):
                at = 2 * at + 1 + (rows[every, f[at]] > t[at])
            score += v[at - (len(v) - 1)]
        return 1 / (1 + np.exp(-score))


def boost(rows: np.ndarray, labels: np.ndarray, trees: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 24, ridge: float = 2.0) -> Boosted:
    """Gradient boosting of logistic loss with binned splits."""
    edges = [np.unique(np.quantile(rows[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(rows.shape[1])]
    binned = np.stack([np.searchsorted(e, rows[:, j], side="left") for j, e in enumerate(edges)], axis=1)
    width = bins + 1
    start = float(np.log((labels.mean() + 1e-6) / (1 - labels.mean() + 1e-6)))
    score = np.full(len(rows), start)
    inner = 2**depth - 1
    out = ([], [], [])
    for _ in range(trees):
        p = 1 / (1 + np.exp(-score))
        grad, hess = labels - p, p * (1 - p)
        f, t, v = np.zeros(inner, np.int64), np.full(inner, np.inf), np.zeros(inner + 1)
        at = np.zeros(len(rows), np.int64)
        for node in range(inner):
            mine = np.flatnonzero(at == node)
            best = (1e-9, 0, -1)
            if len(mine) > 10:
                g, h = grad[mine], hess[mine]
                for j in range(rows.shape[1]):
                    gl = np.cumsum(np.bincount(binned[mine, j], g, width))
                    hl = np.cumsum(np.bincount(binned[mine, j], h, width))
                    gain = (gl**2 / (hl + ridge) + (gl[-1] - gl) ** 2 / (hl[-1] - hl + ridge) - gl[-1] ** 2 / (hl[-1] + ridge))[: len(edges[j])]
                    if len(gain) and gain.max() > best[0]:
                        best = (gain.max(), j, int(gain.argmax()))
            if best[2] >= 0:
                f[node], t[node] = best[1], edges[best[1]][best[2]]
            at[mine] = 2 * node + 1 + (rows[mine, f[node]] > t[node])
        for leaf in range(inner + 1):
            mine = at == leaf + inner
            v[leaf] = rate * grad[mine].sum() / (hess[mine].sum() + ridge)
        score += v[at - inner]
        for x, y in zip(out, (f, t, v), strict=True):
            x.append(y)
    return Boosted(start, *map(np.array, out))


def layouts(n: int, seed: int = 11) -> Iterator[tuple[str, list[bool]]]:
    """Generated pages with the truth of every block element in order: whether it holds main text."""
    rng = random.Random(seed)
    truth: list[bool] = []

    def words(lo: int, hi: int) -> str:
        return " ".join("".join(rng.choice("aeiourstlnmd") for _ in range(rng.randint(2, 9))) + rng.choice(("", "", "", ",", ".")) for _ in range(rng.randint(lo, hi)))

    def el(tag: str, main: bool, inside, names: str = "") -> str:
        truth.append(main)
        marks = f' {rng.choice(("class", "id", "class"))}="{rng.choice(names.split("|"))}"' if names and rng.random() < 0.9 else ""
        return f"<{tag}{marks}>{inside() if callable(inside) else inside}" + (f"</{tag}>" if tag not in ("p", "li") or rng.random() < 0.9 else "")

    def link() -> str:
        return f'<a href="/{words(1, 1)}">{words(1, 3)}</a>'

    def menu() -> str:
        return el(rng.choice(("ul", "ol")), False, lambda: "".join(el("li", False, link()) for _ in range(rng.randint(2, 9))), "menu|links|list")

    def boiler() -> str:
        kind = rng.randrange(9)
        box = rng.choice(("div", "section"))
        if kind == 0:
            return el(rng.choice(("nav", box)), False, lambda: menu() if rng.random() < 0.8 else link() + " " + link(), "nav|main-nav|menu|breadcrumbs|top-menu|navbar")
        if kind == 1:
            return el(rng.choice(("header", box)), False, lambda: (el("h1", False, words(1, 4)) if rng.random() < 0.3 else words(1, 5)) + (menu() if rng.random() < 0.5 else ""), "header|site-header|masthead|banner")
        if kind == 2:
            return el(rng.choice(("footer", box)), False, lambda: "&copy; " + words(3, 25) + (menu() if rng.random() < 0.3 else el("p", False, words(3, 20)) if rng.random() < 0.4 else ""), "footer|site-footer|copyright|legal")
        if kind == 3:
            return el(rng.choice(("aside", box)), False, lambda: el("h3", False, words(1, 3)) + (menu() if rng.random() < 0.6 else el("p", False, words(5, 40))), "sidebar|related|widget|recommended-posts|side")
        if kind == 4:
            return el(rng.choice((box, "p", "aside")), False, words(3, 40), "ad|ads|advert|sponsored|promo|ad-slot")
        if kind == 5:
            return el(box, False, lambda: el("h3", False, words(1, 3)) + "".join(el(rng.choice(("div", "p", "li")), False, lambda: words(3, 60), "comment|reply|comment-body") for _ in range(rng.randint(1, 6))), "comments|discussion|replies|comment-list")
        if kind == 6:
            return el(rng.choice((box, "p")), False, words(4, 40), "notice|cookie-consent|alert|gdpr-message|popup")
        if kind == 7:
            return el("form", False, lambda: el("p", False, words(2, 15)) + "<input name=q><button>go</button>", "search|login|newsletter|subscribe-form")
        return el(box, False, lambda: " ".join(link() for _ in range(rng.randint(2, 8))), "share|social|tags|pager")

    def body_part() -> str:
        kind = rng.random()
        if kind < 0.72:
            return el("p", True, words(1, rng.choice((6, 30, 120))) + (f" {link()} " + words(2, 30) if rng.random() < 0.2 else ""))
        if kind < 0.82:
            return el(rng.choice(("h2", "h3")), True, words(1, 8))
        if kind < 0.88:
            return el(rng.choice(("ul", "ol")), True, lambda: "".join(el("li", True, words(2, 25)) for _ in range(rng.randint(2, 6))))
        if kind < 0.93:
            return el("blockquote", True, lambda: el("p", True, words(5, 50)) if rng.random() < 0.5 else words(5, 40))
        return el("div", True, words(10, 80))

    def article() -> str:
        def inside() -> str:
            parts = [el("h1", True, words(1, 12))] if rng.random() < 0.8 else []
            for _ in range(rng.choice((1, 1, 2, 3, rng.randint(1, 12)))):
                parts.append(body_part())
                if rng.random() < 0.07:
                    parts.append(boiler())
            return "".join(parts)

        tag = rng.choice(("article", "article", "main", "div", "div", "section"))
        names = "article|content|post-content|entry|main-text|story-body" if tag in ("div", "section") or rng.random() < 0.3 else ""
        text = el(tag, True, inside, names)
        if rng.random() < 0.25:
            truth.insert(len(truth_start), True)
            return f'<div class="{rng.choice(("container", "wrapper", "page"))}">{text}</div>'
        return text

    for _ in range(n):
        truth = [True, True]
        head = f"<!DOCTYPE html><html><head><title>{words(1, 5)}</title><script>var a='<p>';</script></head><body>"
        parts = [boiler() for _ in range(rng.randint(0, 4))]
        truth_start = [*truth]
        parts.append(article() if rng.random() < 0.97 else "")
        parts += [boiler() for _ in range(rng.randint(0, 4))]
        yield head + "".join(parts) + ("</body></html>" if rng.random() < 0.8 else ""), truth


_model: list[Boosted] = []


def model(n_layouts: int = 400) -> Boosted:
    """The boosted model, trained once in a process."""
    if not _model:
        rows, labels = [], []
        for page, truth in layouts(n_layouts):
            blocks, _ = parse(page)
            rows.append(features(blocks)[1:])
            labels += truth
            if len(truth) != len(blocks) - 1:
                raise AssertionError(f"{len(truth)} labels for {len(blocks) - 1} blocks")
        _model.append(boost(np.concatenate(rows), np.array(labels, float)))
    return _model[0]


def decode(blocks: list[Block], chance: np.ndarray) -> list[bool]:
    """The most likely choice of kept blocks in which everything below a dropped block is dropped."""
    p = np.clip(chance, 1e-6, 1 - 1e-6)
    keep, drop = (-np.log(p)).tolist(), (-np.log(1 - p)).tolist()
    for i in range(len(blocks) - 1, 0, -1):
        up = blocks[i].parent
        drop[up] += drop[i]
        keep[up] += min(keep[i], drop[i])
    kept = [True] * len(blocks)
    for i in range(1, len(blocks)):
        kept[i] = kept[blocks[i].parent] and keep[i] < drop[i]
    return kept


def main_texts(pages: list[str], boosted: Boosted) -> list[str]:
    """The main text of every page."""
    parsed = [parse(page) for page in pages]
    chance = boosted.probability(np.concatenate([np.zeros((0, 29 + len(TAGS))), *(features(blocks) for blocks, _ in parsed)]))
    ends = np.cumsum([0, *(len(blocks) for blocks, _ in parsed)])
    return [_joined(pieces, decode(blocks, chance[a:b])) for (blocks, pieces), a, b in zip(parsed, ends, ends[1:], strict=False)]


def _joined(pieces: list[tuple[int, str]], kept: list[bool]) -> str:
    out, run, of = [], [], -1

    def end() -> None:
        line = " ".join(html.unescape("".join(run)).split())
        if line:
            out.append(line)
        run.clear()

    for block, piece in pieces:
        if not piece or block != of:
            end()
            of = block
        if piece and kept[block]:
            run.append(piece)
    end()
    return "\n".join(out)


def extract(pages: DataFrame, boosted: Boosted | None = None) -> DataFrame:
    """page_id, url, text and n_chars of every row. A null page is empty and has no text; rows that
    repeat are each read; an empty table gives no rows; extra columns are ignored. White space is
    what Unicode calls so, no-break spaces and U+0085 included."""
    boosted = boosted or model()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                texts = main_texts(part.column(2).to_pylist(), boosted)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([*map(len, texts)], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select("page_id", "url", common.text_or_empty("html").alias("html")).mapInArrow(common.tidy(run), "page_id long, url string, text string, n_chars long")


def query(spark, sf_dir: str) -> DataFrame:
    return extract(common.table(spark, sf_dir, "pages"))
