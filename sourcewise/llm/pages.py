"""Main text of web pages by a linear-chain conditional random field over DOM leaf blocks.

A page is read once by a tolerant tag scanner into leaf blocks: runs of text between block-level tags, each with the features of its open
ancestors: the tags and the words of class, id and role values of the `DEPTH` nearest ones, whether a lexicon has such a word, and every landmark tag however far out.
Each open element works its features out once, so a page costs time in proportion to its length however deep it nests. Features of the text itself are its length,
share of link text and sentence marks. Two labels, main and other, form a chain; weights are trained by
gradient ascent on the likelihood of labelled pages, and Viterbi decoding gives the best labelling of a page.

Labelled pages are composed here from the usual parts of a page (`TEMPLATES` of them), so their labels are known by construction and by no
rule over the features. The weights, some hundreds of numbers, travel with the task.

Defined results: null or empty html gives an empty text; unclosed, misnested and cut-off markup is read as far as it goes, and what follows a
last tag that never ends is dropped; character references are decoded; white space in a block becomes one space; a page whose blocks
are all of the other label gives an empty text; repeated rows give repeated results; an empty table gives no rows; other columns do not matter.
"""

from __future__ import annotations

import html
import random
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NO_ID, whole_id

TEMPLATES = 300
DEPTH = 24
#: Fixed lists of HTML element names and of words common in class and id values.
BLOCKS = frozenset("address article aside blockquote body br button caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html iframe legend li main menu nav ol option p pre section select summary table tbody td textarea tfoot th thead title tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
CLOSED_BY = {"p": BLOCKS - {"br"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr"}, "td": {"td", "th", "tr"}, "th": {"td", "th", "tr"}, "option": {"option"}}
LANDMARKS = tuple("article main nav header footer aside form button select textarea title head noscript menu dialog option label".split())
OTHER_WORDS = frozenset("ad ads advert advertisement adverts banner breadcrumb breadcrumbs comment comments reply replies respond cookie cookies consent notice footer foot header masthead menu nav navbar navigation newsletter pagination pager popup promo promoted related recommended share sharing sidebar side social sponsor sponsored subscribe signup login search tags toolbar widget widgets copyright legal modal gdpr alert".split())
MAIN_WORDS = frozenset("article content main body post entry story text page".split())

ATTRIBUTES = r"((?:[^>=]|=\s*+(?:\"[^\"]*\"|'[^']*')?)*+)"
SCAN = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|noscript|template|svg|iframe)\b(?:[^>=]|=\s*+(?:\"[^\"]*\"|'[^']*')?)*+>.*?(?:</\1\s*>|\Z)"
    r"|<(/?)([a-zA-Z][^\s/>]*)" + ATTRIBUTES + r">|<[!?/][^>]*>|([^<]+)|<",
    re.S | re.I,
)
NAMED = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
WORD = re.compile(r"[a-z]+")


class OpenElements:
    """The open elements in order, with where each tag and the blocks among them stand, and the features of the innermost one."""

    def __init__(self):
        self.stack: list[tuple[str, tuple[str, ...]]] = []
        self.named: list[list[str] | None] = []
        self.at: dict[str, list[int]] = {}
        self.blocks: list[int] = []

    def push(self, tag: str, words: tuple[str, ...]) -> None:
        self.at.setdefault(tag, []).append(len(self.stack))
        if tag in BLOCKS:
            self.blocks.append(len(self.stack))
        self.stack.append((tag, words))
        self.named.append(None)

    def cut(self, start: int) -> None:
        while len(self.stack) > start:
            tag, _ = self.stack.pop()
            self.named.pop()
            self.at[tag].pop()
            if tag in BLOCKS:
                self.blocks.pop()

    def start(self, tag: str) -> None:
        """Close what a start tag implies to be closed."""
        if tag in BLOCKS:
            while self.blocks and tag in CLOSED_BY.get(self.stack[self.blocks[-1]][0], ()):
                self.cut(self.blocks[-1])

    def end(self, tag: str) -> None:
        """Close the innermost element of a tag; an inline one not across the block it stands outside of."""
        found = self.at.get(tag)
        if found and (tag in BLOCKS or not self.blocks or self.blocks[-1] < found[-1]):
            self.cut(found[-1])

    def inside(self, tag: str) -> bool:
        return bool(self.at.get(tag))

    def features(self) -> list[str]:
        if not self.stack:
            return []
        if self.named[-1] is None:
            near = self.stack[-DEPTH:]
            tags = {t for t, _ in near} | {t for t in LANDMARKS if self.at.get(t)}
            words = {w for _, ws in near for w in ws}
            known = [f"lexicon {name}" for name, lexicon in (("other", OTHER_WORDS), ("main", MAIN_WORDS)) if words & lexicon]
            self.named[-1] = [*(f"tag {t}" for t in sorted(tags)), *(f"word {w}" for w in sorted(words)), *known, f"parent {near[-1][0]}"]
        return self.named[-1]


def leaf_blocks(page: str) -> list[tuple[list[str], str, int]]:
    """(features of the open ancestors, text with single spaces, characters inside links) of each block that has text, in page order."""
    out, opened, pieces, link = [], OpenElements(), [], 0
    where: list[str] = []
    last = page.rfind(">") + 1
    tail = page.find("<", last)  # a tag that never ends

    def flush() -> None:
        nonlocal pieces, link
        if pieces:
            text = " ".join(html.unescape("".join(pieces)).split())
            if text:
                out.append((where, text, link))
        pieces, link = [], 0

    for m in SCAN.finditer(page, 0, tail if tail >= 0 else len(page)):
        text = m[5]
        if text is not None or m[0] == "<":
            if not pieces:
                where = opened.features()
            pieces.append(text if text is not None else "<")
            if opened.inside("a"):
                link += len(text or "")
            continue
        if m[3] is None:
            continue
        tag = m[3].lower()
        if tag in BLOCKS:
            flush()
        if m[2]:
            opened.end(tag)
            continue
        opened.start(tag)
        if tag not in VOID and not m[4].endswith("/"):
            named = " ".join(x or y or z for x, y, z in NAMED.findall(m[4])) if m[4] else ""
            opened.push(tag, tuple(WORD.findall(named.lower())[:DEPTH]) if named else ())
    flush()
    return out


def features(block: tuple) -> list[str]:
    where, text, link = block
    out = list(where)
    words = text.count(" ") + 1
    out.append(f"words {min(words.bit_length(), 8)}")
    share = min(link, len(text)) / len(text)
    out.append("links " + ("none" if share == 0 else "some" if share < 0.5 else "most"))
    out.append("ends" if text[-1] in ".!?:;\"')" else "open")
    out.append("bias")
    return out


def page_features(blocks: list[tuple]) -> list[list[str]]:
    return [features(b) for b in blocks]


def template_page(rng: random.Random) -> tuple[list[tuple], list[int]]:
    """Blocks and labels of a page composed of the usual parts; marks in the texts carry the labels."""

    def words(n: int) -> str:
        return " ".join("".join(rng.choice("aeioubcdlmnrst") for _ in range(rng.randint(2, 9))) for _ in range(n))

    def sentence() -> str:
        return words(rng.choice((rng.randint(1, 3), rng.randint(4, 60), rng.randint(4, 60)))).capitalize() + rng.choice([".", ".", ".", "", "!"])

    def other(tag: str, attr: str = "") -> str:
        links = "<ul>" + "".join(f"<li><a href='#'>\x01{words(rng.randint(1, 3))}</a></li>" for _ in range(rng.randint(2, 7))) + "</ul>"
        inner = rng.choice([links, f"<p>\x01{sentence()}</p>", f"\x01{sentence()}", f"<h3>\x01{words(2)}</h3><p>\x01{sentence()}</p>", f"<h2>\x01{words(2)}</h2>{links}", f"<p>\x01{sentence()}<p>\x01{sentence()}", f"\x01{words(2)} <button>\x01{words(1)}</button>", f"\x01&copy; {words(3)}"])
        return f"<{tag}{attr}>{inner}</{tag}>"

    classed = lambda: other(rng.choice(["div", "section", "ul", "p", "div"]), f' {rng.choice(["class", "id"])}="{rng.choice(sorted(OTHER_WORDS))}{rng.choice(["", "-box", "-list", " block", "-wrap"])}"')
    plain = lambda: rng.choice([lambda: other("nav"), lambda: other("header"), lambda: other("footer"), lambda: other("aside"), lambda: f"<form><label>\x01{words(2)}</label><select><option>\x01{words(1)}</select><button>\x01{words(1)}</button></form>", classed, classed])()
    body = [f"<h1>{words(rng.randint(1, 9))}</h1>"]
    for _ in range(rng.randint(1, 12)):
        body.append(rng.choice([f"<p>{sentence()}</p>"] * 6 + [f"<p>{sentence()} <a href='#'>{words(2)}</a> {words(3)}</p>", f"<h2>{words(3)}</h2>", f"<ul><li>{words(5)}</li><li>{words(6)}</ul>", f"<blockquote>{sentence()}</blockquote>", f"<p><b>{sentence()}<br>", f"<table><tr><td>{words(2)}</td><td>{words(2)}</td></tr></table>", f"<pre>{words(9)}</pre>", f"<div>{sentence()}</div>", f"<figure><figcaption>{sentence()}</figcaption></figure>"]))
        if rng.random() < 0.15:
            body.append(rng.choice([classed, lambda: other("aside"), lambda: other("form")])())
    if rng.random() < 0.4:
        kind = rng.choice(["comments", "comment-list", "replies", "respond"])
        body.append(f'<{(tag := rng.choice(["section", "div", "ol"]))} {rng.choice(["class", "id"])}="{kind}"><h2>\x01{words(1)}</h2><div class="comment"><p>\x01{sentence()}</p></div><div class="comment"><p>\x01{sentence()}<p>\x01{sentence()}</div></{tag}>')
    frame = rng.choice(["<article>{}</article>"] * 3 + ["<main>{}</main>", "<main><article>{}</article></main>", '<div class="content">{}</div>', '<div id="main-content">{}</div>', '<div class="post-body entry">{}</div>', '<section class="story">{}</section>', "{}"])
    around = lambda: "".join(plain() for _ in range(rng.randint(0, 4)))
    page = f"{around()}{frame.format(''.join(body))}{around()}"
    if rng.random() < 0.8:
        page = f"<html><head><title>\x01{words(4)}</title></head><body>{page}</body></html>"
    blocks = leaf_blocks(page)
    return [(w, t.replace("\x01", "") or "x", n) for w, t, n in blocks], [int("\x01" not in t) for _, t, _ in blocks]


class ChainField:
    """Two-label linear-chain conditional random field with sparse binary features."""

    def __init__(self, weights: dict[str, tuple[float, float]], step: list[list[float]]):
        self.weights, self.step = weights, step

    def scores(self, feats: list[list[str]]) -> list[tuple[float, float]]:
        get, none = self.weights.get, (0.0, 0.0)
        out = []
        for fs in feats:
            a = b = 0.0
            for f in fs:
                w = get(f, none)
                a += w[0]
                b += w[1]
            out.append((a, b))
        return out

    def decode(self, feats: list[list[str]]) -> list[int]:
        """Labels of the likeliest chain (Viterbi)."""
        if not feats:
            return []
        (s00, s01), (s10, s11) = self.step
        scores = self.scores(feats)
        a, b = scores[0]
        back = []
        for x, y in scores[1:]:
            from_a, from_b = (0 if a + s00 >= b + s10 else 1), (0 if a + s01 >= b + s11 else 1)
            back.append((from_a, from_b))
            a, b = max(a + s00, b + s10) + x, max(a + s01, b + s11) + y
        labels = [0 if a > b else 1]
        for pointer in reversed(back):
            labels.append(pointer[labels[-1]])
        return labels[::-1]

    @classmethod
    def train(cls, data: list[tuple[list[list[str]], list[int]]], rounds: int = 30, rate: float = 0.5, decay: float = 1e-3) -> ChainField:
        """Adaptive gradient ascent on the penalised likelihood, all pages each round."""
        data = [(f, y) for f, y in data if f]
        names = sorted({x for feats, _ in data for fs in feats for x in fs})
        at = {x: i for i, x in enumerate(names)}
        pages = []
        for feats, y in data:
            rows = np.concatenate([np.full(len(fs), i) for i, fs in enumerate(feats)])
            cols = np.array([at[x] for fs in feats for x in fs])
            pages.append((rows, cols, np.array(y), len(feats)))
        w, step = np.zeros((len(names), 2)), np.zeros((2, 2))
        sum_w, sum_s = np.full(w.shape, 1e-6), np.full(step.shape, 1e-6)
        for _ in range(rounds):
            gw, gs = -decay * len(pages) * w, -decay * len(pages) * step
            for rows, cols, y, n in pages:
                emit = np.zeros((n, 2))
                np.add.at(emit, rows, w[cols])
                forward, backward = emit.copy(), np.zeros((n, 2))
                for i in range(1, n):
                    forward[i] += np.logaddexp(forward[i - 1, 0] + step[0], forward[i - 1, 1] + step[1])
                for i in range(n - 2, -1, -1):
                    x = emit[i + 1] + backward[i + 1]
                    backward[i] = np.logaddexp(step[:, 0] + x[0], step[:, 1] + x[1])
                total = np.logaddexp(forward[-1, 0], forward[-1, 1])
                slope = -np.exp(forward + backward - total)
                slope[np.arange(n), y] += 1
                np.add.at(gw, cols, slope[rows])
                if n > 1:
                    gs -= np.exp(forward[:-1, :, None] + step[None] + (emit + backward)[1:, None, :] - total).sum(axis=0)
                    np.add.at(gs, (y[:-1], y[1:]), 1)
            sum_w += gw**2
            sum_s += gs**2
            w += rate * gw / np.sqrt(sum_w)
            step += rate * gs / np.sqrt(sum_s)
        return cls({x: (float(w[i, 0]), float(w[i, 1])) for x, i in at.items()}, step.tolist())


def train(templates: int = TEMPLATES, seed: int = 6) -> ChainField:
    """A field fitted to composed pages."""
    rng = random.Random(seed)
    data = []
    for _ in range(templates):
        blocks, labels = template_page(rng)
        data.append((page_features(blocks), labels))
    return ChainField.train(data)


def main_text(page: str | None, field: ChainField) -> str:
    blocks = leaf_blocks(page or "")
    return "\n".join(text for (_, text, _), y in zip(blocks, field.decode(page_features(blocks)), strict=True) if y)


def extract(pages: DataFrame, field: ChainField | None = None, page_id="page_id", url="url", html_col="html") -> DataFrame:
    """Per page: page_id, url, text, n_chars."""
    field = field or train()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            texts = [main_text(x, field) for x in b["html"]]
            yield pd.DataFrame({"page_id": b["page_id"].array, "url": b["url"].array, "text": texts, "n_chars": [len(t) for t in texts]})

    rows = pages.select(whole_id(page_id).alias("page_id"), F.col(url).cast("string").alias("url"), F.col(html_col).alias("html"))
    found = rows.mapInPandas(run, "page_id long, url string, text string, n_chars long")
    return found.withColumn("page_id", F.nullif(F.col("page_id"), F.lit(NO_ID)))
