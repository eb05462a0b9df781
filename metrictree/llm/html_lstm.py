"""Main text of web pages by a recurrent block labeller.

A page becomes the sequence of its blocks: runs of text between block-level tags, each with the path of open tags (names,
ids and classes). A block's vector has its path and its words, hashed, and a few measures of itself and of the blocks beside it; a
bidirectional LSTM reads the vectors of a page from both ends, so the label of each block (main text or not) depends on all of the page.

No labelled pages exist here, so the network is trained on TRAIN_PAGES pages made up by ``invented_pages``, each with markup habits of
its own; names of classes are blotted out at random on top. Training takes half a minute on the driver, once in a process; the
weights (some 200 KB) are broadcast. Pages that no generator made are in the tests.

Edge cases: null and empty html, and pages without main text, give an empty text; markup that never ends is closed at the end of the
page; pages are read whole; what RAW elements hold (scripts, styles, titles, frames, text fields) is no text of the page, while formulas,
texts of drawings, listings and fallbacks are labelled like other text; repeated rows are treated alike; extra columns are ignored.
"""

from __future__ import annotations

import functools
import html as html_lib
import random
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from .common import need
from .invented_pages import invented_page
from .word_memo import slices

TRAIN_PAGES = 5000
EPOCHS = 12
HIDDEN = 32
PATH_DIMS, WORD_DIMS, MEASURES = 96, 32, 15
WIDTH = PATH_DIMS + WORD_DIMS + MEASURES

#: Element names by their part in HTML.
RAW = {"script", "style", "template", "textarea", "title", "iframe", "noframes", "noembed"}
FORMULA = set("math mi mn mo ms mtext mspace mrow mfrac msqrt mroot mstyle merror mpadded mphantom mfenced menclose msub msup msubsup munder mover munderover mmultiscripts mprescripts mtable mtr mlabeledtr mtd maction semantics annotation annotation-xml".split())
VOID = {"br", "hr", "img", "input", "meta", "link", "area", "base", "col", "embed", "param", "source", "track", "wbr"}
INLINE = set("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark nobr q rp rt ruby s samp small span strike strong sub sup time tt u var wbr br img".split()) | FORMULA
CLOSES_P = set("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section summary table ul".split())
LIKE = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
SCOPE = {"ul", "ol", "dl", "table", "menu", "select", "div", "section", "article", "body"}

_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)", re.S)
_ATTR = re.compile(r"(?:^|\s)(id|class|role|hidden|style|aria-hidden)(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?", re.I)
_NAME = re.compile(r"[a-z]+")


def _marks(attributes: str) -> tuple[str, ...]:
    """Words of ids, classes and roles, and whether the element is hidden."""
    out = []
    for name, value in _ATTR.findall(attributes):
        name, value = name.lower(), value.strip("\"'").lower()
        if name in ("id", "class", "role"):
            out += _NAME.findall(value)
        elif name == "hidden" or (name == "style" and "none" in value and "display" in value) or (name == "aria-hidden" and value == "true"):
            out.append("~hidden")
    return tuple(out)


def blocks(page: str) -> list[tuple[str, tuple, int]]:
    """(text, path, characters inside links) of the blocks of a page that have text, in page order."""
    out: list[tuple[str, tuple, int]] = []
    stack: list[tuple[str, tuple[str, ...]]] = []
    text: list[str] = []
    linked = links = 0
    at, n = 0, len(page)
    path: tuple | None = None

    def flush() -> None:
        nonlocal linked, path
        if text:
            words = " ".join("".join(text).split())
            if words:
                out.append((words, path if path is not None else tuple(stack), linked))
            text.clear()
        linked, path = 0, None

    def take(piece: str) -> None:
        nonlocal linked, path
        if piece:
            if "&" in piece:
                piece = html_lib.unescape(piece)
            if path is None and not piece.isspace():
                path = tuple(stack)
            text.append(piece)
            if links:
                linked += len(piece)

    while at < n:
        m = _TAG.search(page, at)
        if not m:
            take(page[at:])
            break
        take(page[at : m.start()])
        at = m.end()
        name = m[2]
        if name is None:
            continue
        name = name.lower()
        if m[1]:  # end tag
            if name == "a":
                links = max(0, links - 1)
            depth = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == name), None)
            if name not in INLINE:
                flush()
            if depth is not None and (name not in INLINE or all(t[0] in INLINE for t in stack[depth:])):
                del stack[depth:]
            continue
        if name in RAW:
            if not m[3].endswith("/"):
                end = re.compile(rf"</{re.escape(name)}(?=[\s/>])[^>]*>?", re.I).search(page, at)
                at = end.end() if end else n
            if name not in INLINE:
                flush()
            continue
        if name == "xmp":  # its text is taken literally
            flush()
            end = re.compile(r"</xmp(?=[\s/>])[^>]*>?", re.I).search(page, at)
            stack.append((name, _marks(m[3]) if m[3] else ()))
            text.append(page[at : end.start() if end else n])
            flush()
            stack.pop()
            at = end.end() if end else n
            continue
        if m[3].endswith("/") and any(t[0] in ("svg", "math") for t in stack):  # there, unlike in HTML, this closes the element
            if name not in INLINE:
                flush()
            continue
        if name in VOID:
            if name in ("br", "wbr", "img"):
                text.append(" " if name != "wbr" else "")
            else:
                flush()
            continue
        if name not in INLINE:
            flush()
            if name in CLOSES_P:
                for i in range(len(stack) - 1, -1, -1):
                    if stack[i][0] == "p":
                        del stack[i:]
                        break
                    if stack[i][0] not in INLINE:
                        break
            elif name in LIKE:
                for i in range(len(stack) - 1, -1, -1):
                    if stack[i][0] in LIKE[name]:
                        del stack[i:]
                        break
                    if stack[i][0] in SCOPE:
                        break
            links = 0
        elif name == "a":
            links += 1
        stack.append((name, _marks(m[3]) if m[3] else ()))
    flush()
    return out


@functools.lru_cache(1 << 16)
def _spot(token: str, dims: int) -> tuple[int, float]:
    h = zlib.crc32(token.encode("utf-8", "surrogatepass")) * 0x9E3779B1 & 0xFFFFFFFF
    return (h >> 8) % dims, 1.0 if h & 1 else -1.0


@functools.lru_cache(1 << 14)
def _path_vector(path: tuple) -> np.ndarray:
    v, weight = np.zeros(PATH_DIMS, np.float32), 1.0
    for name, marks in reversed([t for t in path if t[0] not in INLINE]):
        for token in (f"<{name}", *(f".{m}" for m in marks)):
            i, sign = _spot(token, PATH_DIMS)
            v[i] += sign * weight
        weight *= 0.85
    return v


def features(pages: list[list[tuple[str, tuple, int]]]) -> np.ndarray:
    """(blocks of all pages, WIDTH)."""
    flat = [b for p in pages for b in p]
    x = np.zeros((len(flat), WIDTH), np.float32)
    if not flat:
        return x
    x[:, :PATH_DIMS] = np.stack([_path_vector(path) for _, path, _ in flat])
    texts = pa.array([t for t, _, _ in flat], pa.large_string())
    lowered = pc.utf8_lower(texts)
    split = pc.split_pattern(lowered, " ")
    words = split.flatten().dictionary_encode()
    names = words.dictionary.to_pylist()
    h = np.fromiter((zlib.crc32(w.encode()) for w in names), np.uint32, len(names)) * np.uint32(0x9E3779B1)
    spot, sign = (h >> np.uint32(8)) % np.uint32(WORD_DIMS), np.where(h & np.uint32(1), 1.0, -1.0)
    code = np.asarray(words.indices)
    n = np.asarray(pc.list_value_length(split)).astype(np.int64)
    row = np.repeat(np.arange(len(flat)), n)
    sums = np.bincount(row * WORD_DIMS + spot[code], sign[code], len(flat) * WORD_DIMS).reshape(-1, WORD_DIMS)
    x[:, PATH_DIMS : PATH_DIMS + WORD_DIMS] = sums / np.sqrt(n)[:, None]
    size = np.asarray(pc.utf8_length(texts)).astype(np.float32)
    linked = np.array([k for _, _, k in flat], np.float32)
    at = np.concatenate([np.arange(len(p), dtype=np.float32) / max(1, len(p) - 1) for p in pages if p] or [np.zeros(0, np.float32)])
    stops = np.asarray(pc.count_substring_regex(texts, r"[.!?…。]")).astype(np.float32)
    own = [np.log1p(size) / 6, np.minimum(1, linked / size), at, np.minimum(1, stops * 20 / size), np.log1p(n) / 5, (n < 4), np.ones(len(flat))]
    x[:, -MEASURES:] = np.stack(own + list(_around(pages, size, linked)), axis=1)
    return x


def _around(pages: list[list[tuple[str, tuple, int]]], size: np.ndarray, linked: np.ndarray) -> np.ndarray:
    """(measures, blocks): depth, heading, listed, and of the element that holds a block and of the one around it: its share of the page's text, links."""
    group, outer, page_of, depth, heading, listed = [], [], [], [], [], []
    for k, p in enumerate(pages):
        for _, path, _ in p:
            tags = [t for t in path if t[0] not in INLINE]
            last = tags[-1][0] if tags else ""
            group.append((k, tuple(tags[:-1])))
            outer.append((k, tuple(tags[:-2])))
            page_of.append(k)
            depth.append(len(tags))
            heading.append(len(last) == 2 and last[0] == "h" and last[1].isdigit())
            listed.append(last in ("li", "td", "th", "dd", "dt"))
    page_of = np.array(page_of, np.int64)
    total = np.bincount(page_of, size, len(pages))[page_of]
    out = [np.array(depth) / 8, np.array(heading), np.array(listed)]
    for keys in (group, outer):
        place: dict = {}
        code = np.array([place.setdefault(g, len(place)) for g in keys], np.int64)
        chars, hrefs = np.bincount(code, size), np.bincount(code, linked)
        out += [(chars[code] / total), np.minimum(1, hrefs[code] / chars[code])]
    out.append(np.log1p(np.bincount(page_of, minlength=len(pages)))[page_of] / 5)
    return np.stack(out).astype(np.float32)


def _sigmoid(v: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(v, -30, 30)))


def _run(x: np.ndarray, mask: np.ndarray, w: dict, side: str) -> tuple[np.ndarray, list]:
    """One direction over (pages, steps, WIDTH). Masked steps keep the state."""
    b, steps, _ = x.shape
    pre = x @ w[f"x{side}"] + w[f"b{side}"]
    h = c = np.zeros((b, HIDDEN), x.dtype)
    out, kept = np.zeros((b, steps, HIDDEN), x.dtype), [None] * steps
    for t in range(steps) if side == "f" else range(steps - 1, -1, -1):
        z = pre[:, t] + h @ w[f"h{side}"]
        i, f, o = (_sigmoid(z[:, k * HIDDEN : (k + 1) * HIDDEN]) for k in range(3))
        g = np.tanh(z[:, 3 * HIDDEN :])
        new = f * c + i * g
        th = np.tanh(new)
        m = mask[:, t, None]
        kept[t] = (h, c, i, f, o, g, th)
        h, c = np.where(m, o * th, h), np.where(m, new, c)
        out[:, t] = h
    return out, kept


def probabilities(x: np.ndarray, mask: np.ndarray, w: dict) -> np.ndarray:
    both = np.concatenate([_run(x, mask, w, "f")[0], _run(x, mask, w, "r")[0]], axis=2)
    return _sigmoid(both @ w["out"] + w["bias"])[:, :, 0]


def _step(x: np.ndarray, mask: np.ndarray, y: np.ndarray, w: dict) -> dict:
    """Gradients of the mean log loss."""
    runs = {s: _run(x, mask, w, s) for s in "fr"}
    both = np.concatenate([runs["f"][0], runs["r"][0]], axis=2)
    p = _sigmoid(both @ w["out"] + w["bias"])[:, :, 0]
    d = ((p - y) * mask / mask.sum())[:, :, None]
    grad = {"out": np.einsum("bth,btk->hk", both, d), "bias": d.sum(axis=(0, 1))}
    back = d @ w["out"].T
    for s, part in (("f", back[:, :, :HIDDEN]), ("r", back[:, :, HIDDEN:])):
        steps = x.shape[1]
        dz = np.zeros((x.shape[0], steps, 4 * HIDDEN), x.dtype)
        gh = np.zeros_like(w[f"h{s}"])
        dh = dc = np.zeros((x.shape[0], HIDDEN), x.dtype)
        for t in range(steps - 1, -1, -1) if s == "f" else range(steps):
            h, c, i, f, o, g, th = runs[s][1][t]
            m = mask[:, t, None]
            dh = dh + part[:, t]
            own, keep = dh * m, dh * ~m
            dnew = dc * m + own * o * (1 - th * th)
            dz[:, t] = np.concatenate([dnew * g * i * (1 - i), dnew * c * f * (1 - f), own * th * o * (1 - o), dnew * i * (1 - g * g)], axis=1)
            gh += h.T @ dz[:, t]
            dh = dz[:, t] @ w[f"h{s}"].T + keep
            dc = dnew * f + dc * ~m
        grad[f"x{s}"], grad[f"h{s}"], grad[f"b{s}"] = np.einsum("btf,btz->fz", x, dz), gh, dz.sum(axis=(0, 1))
    return grad


def padded(x: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    mask = np.arange(int(sizes.max()))[None, :] < sizes[:, None]
    out = np.zeros((*mask.shape, x.shape[1]), x.dtype)
    out[mask] = x
    return out, mask


def train(pages: list[tuple[str, list[bool]]], epochs: int = EPOCHS, seed: int = 3) -> dict:
    rng = np.random.default_rng(seed)
    read = [(blocks(h), np.array(y, np.float32)) for h, y in pages]
    if any(len(b) != len(y) for b, y in read):
        raise ValueError("a label for each block")
    xs = [features([b]) for b, _ in read]
    w = {"out": rng.standard_normal((2 * HIDDEN, 1)) * 0.2, "bias": np.zeros(1)}
    for s in "fr":
        w |= {f"x{s}": rng.standard_normal((WIDTH, 4 * HIDDEN)) * 0.1, f"h{s}": rng.standard_normal((HIDDEN, 4 * HIDDEN)) * 0.15, f"b{s}": np.repeat([0.0, 1.0, 0.0, 0.0], HIDDEN)}
    w = {k: v.astype(np.float32) for k, v in w.items()}
    first, second = ({k: np.zeros_like(v) for k, v in w.items()} for _ in range(2))
    order = sorted(range(len(read)), key=lambda i: len(xs[i]))
    groups = [order[i : i + 32] for i in range(0, len(order), 32)]
    n = 0
    for epoch in range(epochs):
        rate = 0.012 * (1 - epoch / epochs) + 0.0005
        for g in rng.permutation(len(groups)):
            own = [i for i in groups[g] if len(xs[i])]
            sizes = np.array([len(xs[i]) for i in own])
            x, mask = padded(np.concatenate([xs[i] for i in own]), sizes)
            y = np.zeros(mask.shape, np.float32)
            y[mask] = np.concatenate([read[i][1] for i in own])
            x = x * (rng.random((len(own), 1, WIDTH)) > 0.03)  # no single feature decides
            x[:, :, :PATH_DIMS] *= rng.random((len(own), 1, 1)) > 0.1  # nor do names alone
            grad = _step(x.astype(np.float32), mask, y, w)
            n += 1
            for k, v in grad.items():
                v = np.clip(v, -1, 1)
                first[k] = 0.9 * first[k] + 0.1 * v
                second[k] = 0.999 * second[k] + 0.001 * v * v
                w[k] -= (rate * (first[k] / (1 - 0.9**n)) / (np.sqrt(second[k] / (1 - 0.999**n)) + 1e-8)).astype(np.float32)
    return w


@functools.lru_cache(1)
def trained() -> dict:
    rng = random.Random(17)
    return train([invented_page(rng) for _ in range(TRAIN_PAGES)])


def label_pages(pages: list[list[tuple[str, tuple, int]]], w: dict) -> list[np.ndarray]:
    """For each page, which of its blocks are main text. Pages of like length go through the network together."""
    x = features(pages)
    sizes = np.array([len(p) for p in pages], np.int64)
    at = np.cumsum(sizes) - sizes
    out: list = [np.zeros(0, bool)] * len(pages)
    order = [i for i in np.argsort(sizes, kind="stable") if sizes[i]]
    lo = 0
    while lo < len(order):
        hi = min(len(order), lo + 256)
        while hi > lo + 1 and (hi - lo) * sizes[order[hi - 1]] > 20_000:
            hi = lo + (hi - lo + 1) // 2
        own = order[lo:hi]
        rows, mask = padded(np.concatenate([x[at[i] : at[i] + sizes[i]] for i in own]), sizes[own])
        p = probabilities(rows, mask, w)
        for i, row in zip(own, p, strict=True):
            out[i] = row[: sizes[i]] >= 0.5
        lo = hi
    return out


def extract_text(pages: DataFrame) -> DataFrame:
    """``page_id, url, text, n_chars`` for each row."""
    sent = pages.sparkSession.sparkContext.broadcast(trained())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = sent.value
        for whole in batches:
            for b in slices(whole, "html", 4 << 20):
                read = [blocks(h) if h else [] for h in b.column("html").to_pylist()]
                main = label_pages(read, w)
                texts = ["\n".join(t for (t, _, _), m in zip(p, keep, strict=True) if m) for p, keep in zip(read, main, strict=True)]
                yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return need(pages, page_id="long", url="string", html="string").mapInArrow(run, "page_id long, url string, text string, n_chars long")
