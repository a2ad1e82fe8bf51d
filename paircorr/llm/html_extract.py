"""Main-text extraction with a linear-chain conditional random field over DOM leaf blocks.

A page becomes its leaf blocks in page order, each with the tags and class words of its ancestors and
a few features of its text. The field has two labels (article or not), is trained on labelled pages by
maximum likelihood and decoded by Viterbi. No page table comes with labels, so the labelled pages are written
by ``labelled_pages``: layouts of many kinds in which every block's label is known.
"""

from __future__ import annotations

import html as entities
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from paircorr.llm.common import ship, widened

#: HTML elements by how they bear on blocks.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style title textarea noscript template svg iframe select object xmp".split())
BLOCK = frozenset(
    "address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split()
)
#: An opening tag of the key ends an open element of the set.
ENDS = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
#: Words in class, id and role attributes, by what they tell.
HINTS = {
    "nav": "nav menu breadcrumb breadcrumbs navbar toc pagination pager skip navigation",
    "foot": "footer foot copyright colophon legal bottom",
    "head": "header masthead banner topbar logo branding",
    "side": "sidebar aside widget related recommended trending popular side rail complementary more",
    "ad": "ad ads advert advertisement adverts sponsor sponsored promo promotion banner-ad adsense",
    "comment": "comment comments reply replies discussion disqus respond reader",
    "notice": "cookie cookies consent notice alert gdpr popup modal warning message overlay toast privacy",
    "form": "form search login signup subscribe newsletter subscription register",
    "share": "share social sharing follow tags author byline meta",
    "main": "article content post entry main story text body prose articlebody",
}
_hint = {w: k for k, ws in HINTS.items() for w in ws.split()}
_token = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z))*)(?:>|\Z)", re.S)
_attr = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_hidden = re.compile(r"(?:^|\s)hidden(?:\s|=|/|$)|display\s*:\s*none|aria-hidden\s*=\s*[\"']?true", re.I)
_word = re.compile(r"[a-z]+(?:-ad\b)?")
_space = re.compile(r"\s+")
_STOP = re.compile(r"[.!?…:;\"”»]\s*$")


def blocks(page: str) -> list[tuple[str, tuple[str, ...], float]]:
    """Leaf blocks ``(text, ancestor features, link share)`` in page order. Comments, declarations, scripts, styles and other raw elements give no text."""
    out: list = []
    stack: list[tuple[str, tuple[str, ...]]] = [("", ())]
    parts: list[str] = []
    linked = 0

    def flush() -> None:
        nonlocal linked
        if parts:
            text = _space.sub(" ", entities.unescape("".join(parts))).strip()
            if text:
                own = next((i for i in range(len(stack) - 1, 0, -1) if stack[i][0] in BLOCK), 0)
                out.append((text, (*stack[own][1], f"leaf:{stack[own][0]}"), min(1.0, linked / len(text))))
            parts.clear()
        linked = 0

    def add(text: str) -> None:
        nonlocal linked
        parts.append(text)
        if any(t == "a" for t, _ in stack[-3:]):
            linked += len(text.strip())

    at = 0
    while at < len(page):
        m = _token.search(page, at)
        if m is None:
            add(page[at:])
            break
        if m.start() > at:
            add(page[at : m.start()])
        at = m.end()
        tag = (m[2] or "").lower()
        if not tag:
            continue
        if m[1]:
            if tag in BLOCK:
                flush()
            for i in range(len(stack) - 1, 0, -1):
                if stack[i][0] == tag:
                    del stack[i:]
                    break
                if stack[i][0] in ("table", "article", "body") and tag not in ("html", "body", "article", "main", "div", "section", "table"):
                    break
            continue
        if tag in RAW:
            if not m[3].rstrip().endswith("/") or tag in ("script", "style", "title", "textarea"):
                end = re.compile(rf"</{tag}\b[^>]*>", re.I).search(page, at)
                at = end.end() if end else len(page)
            if tag == "title":
                continue
            add(" ")
            continue
        if tag in BLOCK:
            flush()
            if tag in BLOCK and stack[-1][0] not in BLOCK and any(t == "p" for t, _ in stack) and tag != "li":
                # a block ends an open paragraph, with the inline elements in it
                i = max(i for i in range(1, len(stack)) if stack[i][0] == "p")
                if not any(t in BLOCK for t, _ in stack[i + 1 :]):
                    del stack[i:]
            elif stack[-1][0] == "p":
                stack.pop()
        for name in ENDS.get(tag, ()):
            for i in range(len(stack) - 1, 0, -1):
                if stack[i][0] == name:
                    del stack[i:]
                    break
                if stack[i][0] in ("ul", "ol", "table", "dl", "select", "div", "article", "section", "body", "td", "th") and stack[i][0] not in ENDS[tag]:
                    break
        if tag in VOID:
            add(" ")
            continue
        marks = stack[-1][1]
        if tag in BLOCK or m[3]:
            new = {f"in:{tag}"} if tag in BLOCK else set()
            if m[3]:
                for a in _attr.finditer(m[3]):
                    words = _word.findall((a[1] or a[2] or a[3] or "").lower())
                    new |= {f"hint:{_hint[w]}" for w in words if w in _hint}
                if _hidden.search(m[3]):
                    new.add("hint:hidden")
            if not new <= set(marks):
                marks = (*marks, *(x for x in sorted(new) if x not in marks))
        if not m[3].endswith("/"):
            stack.append((tag, marks))
    flush()
    return out


def features(page: list[tuple[str, tuple[str, ...], float]]) -> list[list[str]]:
    """Names of the binary features of each block."""
    out = []
    n = len(page)
    for i, (text, marks, link) in enumerate(page):
        size = len(text)
        f = [*marks, f"size:{min(6, size.bit_length() // 2)}", f"link:{int(link * 3.99)}", "stop" if _STOP.search(text) else "nostop", f"at:{4 * i // n}", "bias"]
        if "©" in text or "copyright" in text[:80].lower():
            f.append("copyright")
        if "in:article" not in marks and "in:main" not in marks and "hint:main" not in marks:
            f.append("outside")
        if size < 40 and link == 0:
            f.append("short")
        out.append(f)
    return out


@dataclass
class Field:
    """Weights of a two-label chain: per feature and label, per label pair, and for the first label."""

    index: dict[str, int]
    emit: np.ndarray
    move: np.ndarray
    first: np.ndarray

    def __post_init__(self):
        self.gap = {k: float(self.emit[i, 1] - self.emit[i, 0]) for k, i in self.index.items()}

    def decode(self, page: list[list[str]]) -> list[int]:
        """Most likely labels by Viterbi; a tie goes to the article."""
        if not page:
            return []
        get, (m00, m01, m10, m11) = self.gap.get, self.move.ravel().tolist()
        a, b = float(self.first[0]), float(self.first[1]) + sum(get(x, 0.0) for x in page[0])
        back = []
        for f in page[1:]:
            e = sum(get(x, 0.0) for x in f)
            to0, to1 = (a + m00, b + m10), (a + m01, b + m11)
            back.append((int(to0[1] >= to0[0]), int(to1[1] >= to1[0])))
            a, b = max(to0), max(to1) + e
        out = [int(b >= a)]
        for step in reversed(back):
            out.append(step[out[-1]])
        return out[::-1]


def train(pages: list[tuple[list[list[str]], list[int]]], rounds: int = 150, rate: float = 0.3, ridge: float = 0.02) -> Field:
    """Maximum-likelihood weights by adaptive gradient steps; forward and backward run over all pages at once."""
    pages = [p for p in pages if p[1]]
    names = sorted({f for fs, _ in pages for x in fs for f in x})
    index = {f: i for i, f in enumerate(names)}
    longest, n = max(len(y) for _, y in pages), len(pages)
    x = np.zeros((n, longest, len(names)), np.float32)
    y, real = np.zeros((n, longest), int), np.zeros((n, longest), bool)
    for i, (fs, ys) in enumerate(pages):
        for j, f in enumerate(fs):
            x[i, j, [index[k] for k in f]] = 1
        y[i, : len(ys)], real[i, : len(ys)] = ys, True
    emit, move, first = np.zeros((len(names), 2)), np.zeros((2, 2)), np.zeros(2)
    sums = [np.full_like(w, 1e-6) for w in (emit, move, first)]
    gold = np.eye(2)[y] * real[..., None]
    both = real[:, 1:] & real[:, :-1]
    gold_move = np.zeros((2, 2))
    for s in (0, 1):
        for t in (0, 1):
            gold_move[s, t] = (both & (y[:, :-1] == s) & (y[:, 1:] == t)).sum()
    flat = x.reshape(-1, len(names))
    for _ in range(rounds):
        e = (flat @ emit.astype(np.float32)).reshape(n, longest, 2).astype(float)
        fwd, bwd = np.zeros((n, longest, 2)), np.zeros((n, longest, 2))
        fwd[:, 0] = e[:, 0] + first
        for j in range(1, longest):
            step = np.logaddexp.reduce(fwd[:, j - 1, :, None] + move[None], axis=1) + e[:, j]
            fwd[:, j] = np.where(real[:, j, None], step, fwd[:, j - 1])
        total = np.logaddexp.reduce(fwd[:, -1], axis=1)
        for j in range(longest - 2, -1, -1):
            step = np.logaddexp.reduce(move[None] + (e[:, j + 1] + bwd[:, j + 1])[:, None, :], axis=2)
            bwd[:, j] = np.where(real[:, j + 1, None], step, bwd[:, j + 1])
        prob = np.exp(fwd + bwd - total[:, None, None]) * real[..., None]
        pair = np.exp(fwd[:, :-1, :, None] + move[None, None] + (e[:, 1:] + bwd[:, 1:])[:, :, None, :] - total[:, None, None, None]) * both[..., None, None]
        grads = [
            (flat.T @ (gold - prob).reshape(-1, 2)) / n - ridge * emit,
            (gold_move - pair.sum((0, 1))) / n - ridge * move,
            (gold[:, 0] - prob[:, 0]).sum(0) / n - ridge * first,
        ]
        for w, s, g in zip((emit, move, first), sums, grads, strict=True):
            s += g * g
            w += rate * g / np.sqrt(s)
    return Field(index, emit, move, first)


GOOD = "\x02"
PAGES = 400


def labelled_pages(count: int = PAGES, seed: int = 7) -> Iterator[tuple[list, list[int]]]:
    """Blocks and labels of written pages: articles in several containers among menus, headers, footers, sidebars, notices, adverts, forms and comments."""
    r = random.Random(seed)
    syllables = [a + b for a in "b d f k l m n p r s t v sch tr st".split() for b in "a e i o u an er on".split()]

    def words(n: int) -> str:
        return " ".join("".join(r.choice(syllables) for _ in range(r.randint(1, 3))) for _ in range(n))

    def sentence(lo: int = 4, hi: int = 25) -> str:
        return words(r.randint(lo, hi)).capitalize() + r.choice(".....!?")

    def para() -> str:
        return " ".join(sentence() for _ in range(r.choice([1, 1, 2, 4, 8])))

    def good(inner: str) -> str:
        return GOOD + inner

    def links(n: int) -> str:
        return "".join(f'<li><a href="/{words(1)}">{words(r.randint(1, 3))}</a></li>' for _ in range(n))

    def cls(*names: str) -> str:
        return f'{r.choice(["class", "id", "class"])}="{r.choice(names)}"'

    def article() -> str:
        parts = [f"<h1>{good(words(r.randint(2, 9)))}</h1>"] if r.random() < 0.8 else []
        for _ in range(r.randint(1, 9)):
            k = r.random()
            if k < 0.62:
                t = para()
                if r.random() < 0.3:
                    t = f"<b>{t}" + r.choice(["</b>", "<br>", ""])
                if r.random() < 0.2:
                    t += f' <a href="#">{words(2)}</a> {sentence()}'
                parts.append(f"<p>{good(t)}" + r.choice(["</p>", "</p>", ""]))
            elif k < 0.72:
                parts.append(f"<h{r.choice('23')}>{good(words(r.randint(1, 6)))}</h2>")
            elif k < 0.8:
                parts.append("<ul>" + "".join(f"<li>{good(sentence(2, 12))}</li>" for _ in range(r.randint(1, 5))) + "</ul>")
            elif k < 0.86:
                parts.append(f"<blockquote><p>{good(para())}</p></blockquote>")
            elif k < 0.9:
                parts.append(f"<pre>{good(para())}</pre>")
            elif k < 0.94:
                parts.append(f"<table><tr><td>{good(words(3))}</td><td>{good(words(2))}</td></tr></table>")
            elif k < 0.97:
                parts.append(f"<div {cls('ad', 'ads', 'advert', 'sponsored', 'promo')}>{r.choice([sentence(), para()])}</div>")
            else:
                parts.append(f"<aside {cls('related', 'widget')}><p>{sentence()}</p></aside>")
        return "".join(parts)

    def junk(kind: str) -> str:
        t = r.choice([sentence(), para(), words(3)])
        if kind == "nav":
            return r.choice([f"<nav><ul>{links(r.randint(2, 8))}</ul></nav>", f"<div {cls('menu', 'nav', 'navbar', 'breadcrumbs')}>{links(r.randint(2, 6))}</div>", f'<ul role="navigation">{links(4)}</ul>'])
        if kind == "head":
            return r.choice([f"<header><p>{t}</p>{links(2)}</header>", f"<div {cls('header', 'masthead', 'topbar')}><h1>{words(2)}</h1>{t}</div>"])
        if kind == "foot":
            return r.choice([f"<footer>{r.choice(['&copy; ', 'Copyright ', ''])}{t}</footer>", f"<div {cls('footer', 'copyright', 'legal')}><p>{t}</p></div>"])
        if kind == "side":
            return r.choice([f"<aside><h2>{words(2)}</h2><p>{t}</p><ul>{links(3)}</ul></aside>", f"<div {cls('sidebar', 'related', 'widget', 'popular')}><p>{t}</p><p>{para()}</p></div>"])
        if kind == "ad":
            return r.choice([f"<div {cls('ad', 'ads', 'advert', 'sponsor', 'promo', 'ad-banner')}>{t}</div>", f"<section {cls('sponsored', 'advertisement')}><p>{t}</p></section>"])
        if kind == "notice":
            return r.choice([f"<div {cls('cookie-notice', 'consent', 'alert', 'gdpr', 'popup', 'modal', 'notice')}><p>{t}</p><button>{words(1)}</button></div>", f'<dialog open><p>{t}</p></dialog>', f'<div role="alert">{t}</div>'])
        if kind == "form":
            return f"<form {cls('search', 'login', 'newsletter', 'subscribe')}><label>{words(2)}</label><input><p>{t}</p><button>{words(1)}</button></form>"
        return r.choice(
            [
                f"<section {cls('comments', 'discussion', 'reader-comments')}><h3>{words(1)}</h3>" + "".join(f"<div {cls('comment', 'reply')}><p>{r.choice([sentence(), para()])}</p></div>" for _ in range(r.randint(1, 5))) + "</section>",
                f"<ol {cls('comment-list', 'comments')}>" + "".join(f"<li>{r.choice([sentence(), para()])}</li>" for _ in range(r.randint(1, 4))) + "</ol>",
                f"<div {cls('comments')}><article {cls('comment')}><p>{para()}</p></article></div>",
            ]
        )

    for _ in range(count):
        body = article()
        kind = r.random()
        if kind < 0.35:
            body = f"<article>{body}</article>"
        elif kind < 0.5:
            body = f"<main>{body}</main>"
        elif kind < 0.7:
            body = f"<div {cls('content', 'post', 'entry-content', 'article-body', 'story', 'main')}>{body}</div>"
        elif kind < 0.8:
            body = f"<main><article {cls('post', 'entry')}>{body}</article></main>"
        elif kind < 0.9:
            body = f"<section>{body}</section>"
        else:
            body = f"<div>{body}</div>"
        before = [junk(k) for k in ("notice", "head", "nav", "ad", "side", "form") if r.random() < 0.4]
        after = [junk(k) for k in ("comment", "side", "form", "ad", "nav", "foot", "notice") if r.random() < 0.4]
        r.shuffle(before)
        page = "<html><head><title>" + words(3) + "</title></head><body>" + "".join(before) + body + "".join(after) + "</body></html>"
        got = blocks(page)
        yield [(t.replace(GOOD, ""), m, s) for t, m, s in got], [int(GOOD in t) for t, _, _ in got]


_fields: dict = {}


def default_field(pages: int = PAGES, seed: int = 7) -> Field:
    """The field trained on the written pages; once a process."""
    if (pages, seed) not in _fields:
        _fields[pages, seed] = train([(features(b), y) for b, y in labelled_pages(pages, seed)])
    return _fields[pages, seed]


def main_text(page: str, field: Field) -> str:
    got = blocks(page)
    return "\n".join(b[0] for b, y in zip(got, field.decode(features(got)), strict=True) if y)


def extract(pages: DataFrame, field: Field | None = None, html_col: str = "html") -> DataFrame:
    """All rows and columns of ``pages`` plus ``_pc_text``, the main text.

    A null or empty page, and one without an article block, gives an empty text. Whole pages are
    read, however long; broken markup is taken as far as it goes. Repeated rows and an empty table pass as they are.
    """
    spark = pages.sparkSession
    ship(spark)
    told = spark.sparkContext.broadcast(field or default_field())  # one weight per feature name
    schema, at = widened(pages.schema, "_pc_text string"), pages.columns.index(html_col)
    names = schema.names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = told.value
        for b in batches:
            text = [main_text(p.as_py() or "", f) for p in b.column(at)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(text, pa.string())], names=names)

    return pages.mapInArrow(run, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import functions as F

    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    out = extract(pages)
    return out.select("page_id", "url", F.col("_pc_text").alias("text"), F.length("_pc_text").cast("long").alias("n_chars"))
