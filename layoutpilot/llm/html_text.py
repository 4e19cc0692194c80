"""Main text of web pages by a recurrent block labeller.

A page becomes the sequence of its leaf blocks (text between block-level tags). Each block has a vector: hashed elements of its tag path
with their class and id words, the mean of the hashed words of its text (every word), and a few shapes (length, share of link text,
punctuation). A bidirectional LSTM in numpy reads the sequence and labels every block with the whole page in view.

The model is trained here, on pages that ``training_page`` invents from a grammar of layouts with known labels
(never on the input). It is fitted once per driver process, in some seconds, and is the same each time.

Defined results: null and empty pages have empty text; markup that never closes is closed at the end; what is no tag is text; a
page without any main block has empty text; repeated rows come back each; very long pages are read whole, in time linear in the
page (``CHUNK`` blocks at a time, with the states of both directions carried on, so memory stays bounded); an empty table gives
an empty one; of the input only id, url and html are read, so other columns may have any name. The contents of script, style,
noscript, template, svg and iframe elements are not text; those of all others are, formulas and fallbacks of objects too.
"""

from __future__ import annotations

import html
import random
import re
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from layoutpilot.llm.common import table

TAG = re.compile(r"[a-zA-Z][^\s/>]*+")
#: The rest of a tag: a quote counts where a value starts, if it is ever closed.
REST = re.compile(r"(?:[^>=]++|=\s*+(?>\"[^\"]*+\"|'[^']*+')|=)*+>")
NAMES = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
#: Elements that start and end a block.
BLOCKS = frozenset(
    "address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 "
    "head header hgroup hr html label legend li main menu nav ol optgroup option p pre search section select summary table tbody td textarea tfoot th thead title tr ul".split()
)
#: Elements whose content is not shown as text.
HIDDEN_TEXT = frozenset("script style noscript template svg iframe".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: An opening tag on the left closes an open one on the right.
CLOSES = {
    "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"},
}
PATH, WORDS, SHAPES = 64, 32, 8
INPUT, HIDDEN, CHUNK = PATH + WORDS + SHAPES, 16, 256
#: The weight of the mean word of a block against the elements of its path.
WORD_SCALE = 1.0
_names: dict[tuple, np.ndarray] = {}
_spots: dict[str, tuple[int, float]] = {}


class Path:
    """The open block elements around a block: a link to the path above and the names of the innermost element."""

    __slots__ = ("above", "names", "last", "seen")

    def __init__(self, above: Path | tuple, names: tuple):
        self.above, self.names, self.seen = above, names, None
        self.last = ((above.last if above else ()) + names)[-3:]


def _tags(page: str) -> Iterator[tuple[str, str, str]]:
    """(kind, name or text, attributes) in page order; kind is text, open or close. Time is linear in the page.

    What is no tag is text. A page whose last tags are swallowed by quotes that pair up wrongly is read on from there without
    regard to quotes."""
    at, n, last, quotes = 0, len(page), page.rfind(">"), True
    unclosed: set[str] = set()
    while at < n:
        j = page.find("<", at)
        if j < 0:
            j = n
        if j > at:
            yield "text", page[at:j], ""
        if j == n:
            return
        mark, at = page[j + 1 : j + 2], j + 1
        if page.startswith("<!--", j):
            k = page.find("-->", j + 4)
            at = n if k < 0 else k + 3
        elif j > last:
            yield "text", "<", ""
        elif mark == "/" or mark == "!" or mark == "?":
            name = TAG.match(page, j + 2) if mark == "/" else None
            if name:
                yield "close", name[0].lower(), ""
            at = page.find(">", j) + 1
        elif name := TAG.match(page, j + 1):
            rest = REST.match(page, name.end()) if quotes else None
            if rest is None:
                quotes = False
            at = rest.end() if rest else page.find(">", name.end()) + 1
            element = name[0].lower()
            yield "open", element, page[name.end() : at - 1]
            if element in HIDDEN_TEXT and element not in unclosed:
                close = re.compile(rf"</{element}\s*>", re.I).search(page, at)
                if close:
                    at = close.end()
                elif element in ("script", "style"):
                    at = n
                else:
                    unclosed.add(element)
        else:
            yield "text", "<", ""


def blocks_of(page: str) -> list[tuple[Path | tuple, str, int]]:
    """(tag path, text, characters inside links) of each block with text, in page order."""
    stack: list[tuple[str, Path | tuple, int]] = []  # name, path, place of the innermost block element
    open_now: Counter[str] = Counter()
    out: list[tuple[Path | tuple, str, int]] = []
    buffer: list[str] = []
    linked = 0

    def flush() -> None:
        nonlocal linked
        if buffer:
            text = "".join(buffer)
            text = " ".join((html.unescape(text) if "&" in text else text).split())
            if text:
                out.append((stack[-1][1] if stack else (), text, linked))
            buffer.clear()
        linked = 0

    def drop(k: int) -> None:
        for x in stack[k:]:
            open_now[x[0]] -= 1
        del stack[k:]

    for kind, name, attrs in _tags(page):
        if kind == "text":
            buffer.append(name)
            if open_now["a"]:
                linked += len(name)
        elif kind == "close":
            if name in BLOCKS:
                flush()
            if open_now[name]:
                k = len(stack) - 1
                while stack[k][0] != name:
                    k -= 1
                drop(k)
        elif name == "br":
            buffer.append(" ")
        elif name in BLOCKS:
            flush()
            shut = CLOSES.get(name, ())
            k = stack[-1][2] if stack else -1
            while k >= 0 and (stack[k][0] == "p" or stack[k][0] in shut):
                drop(k)
                k = stack[-1][2] if stack else -1
            words = [w for g in NAMES.findall(attrs) for v in g if v for w in re.split(r"[^a-z]+", v.lower()) if w] if attrs else []
            stack.append((name, Path(stack[-1][1] if stack else (), (f"<{name}", *(f".{w}" for w in words))), len(stack)))
            open_now[name] += 1
        elif name not in VOID:
            stack.append((name, stack[-1][1] if stack else (), stack[-1][2] if stack else -1))
            open_now[name] += 1
    flush()
    return out


def _spot(word: str, n: int) -> tuple[int, float]:
    h = zlib.crc32(word.encode())
    return h % n, 1.0 if h >> 16 & 1 else -1.0


def _path_vector(path: Path | tuple) -> np.ndarray:
    """The sum of the hashed names on a path; every path is summed once, from the nearest one above that is known."""
    todo = []
    while path and path.seen is None:
        todo.append(path)
        path = path.above
    v = path.seen if path else np.zeros(PATH, np.float32)
    for p in reversed(todo):
        own = _names.get(p.names)
        if own is None:
            own = np.zeros(PATH, np.float32)
            for x in p.names:
                for salt in ("a", "b"):
                    k, s = _spot(salt + x, PATH)
                    own[k] += s
            if len(_names) > 20_000:
                _names.clear()
            _names[p.names] = own
        v = p.seen = v + own
    return v


def _word_vector(words: list[str]) -> np.ndarray:
    """The mean of the hashed words of a block, every one of them."""
    v = [0.0] * WORDS
    for w in words:
        spot = _spots.get(w)
        if spot is None:
            if len(_spots) > 100_000:
                _spots.clear()
            spot = _spots[w] = _spot(w.lower(), WORDS)
        v[spot[0]] += spot[1]
    return np.array(v, np.float32) * (WORD_SCALE / len(words))


def vectors(blocks: list[tuple[Path | tuple, str, int]], first: int = 0, upto: int | None = None) -> np.ndarray:
    """Inputs of the blocks from ``first`` to ``upto``; positions are those in the whole page."""
    part = blocks[first:upto]
    out = np.zeros((len(part), INPUT), np.float32)
    for i, (path, text, linked) in enumerate(part):
        out[i, :PATH] = _path_vector(path)
        words = text.split(" ")
        n = len(words)
        out[i, PATH : PATH + WORDS] = _word_vector(words)
        size = len(text)
        out[i, PATH + WORDS :] = (
            min(np.log1p(n), 6) / 3, min(np.log1p(size), 9) / 4, min(linked / size, 1.0), text[-1] in ".!?:;\"'”", "©" in text,
            min(sum(map(text.count, ".,;")) / n, 1.0), any(p in ("<h1", "<h2", "<h3", "<h4") for p in (path.last if path else ())), (first + i) / len(blocks),
        )
    return out


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _forward(x: np.ndarray, w: np.ndarray, u: np.ndarray, b: np.ndarray):
    """Hidden states of one LSTM over x (time, batch, input), with what its gradient needs."""
    steps, batch, _ = x.shape
    pre = x @ w + b
    h, c = np.zeros((batch, HIDDEN), np.float32), np.zeros((batch, HIDDEN), np.float32)
    states, kept = np.empty((steps, batch, HIDDEN), np.float32), []
    for t in range(steps):
        z = pre[t] + h @ u
        s = _sigmoid(z[:, : 3 * HIDDEN])
        i, f, o, g = s[:, :HIDDEN], s[:, HIDDEN : 2 * HIDDEN], s[:, 2 * HIDDEN :], np.tanh(z[:, 3 * HIDDEN :])
        c_new = f * c + i * g
        tc = np.tanh(c_new)
        kept.append((i, f, o, g, c, tc, h))
        c, h = c_new, o * tc
        states[t] = h
    return states, kept


def _backward(x: np.ndarray, w: np.ndarray, u: np.ndarray, kept: list, d_states: np.ndarray):
    steps, batch, _ = x.shape
    dh, dc = np.zeros((batch, HIDDEN), np.float32), np.zeros((batch, HIDDEN), np.float32)
    dz_all, du = np.empty((steps, batch, 4 * HIDDEN), np.float32), np.zeros_like(u)
    for t in range(steps - 1, -1, -1):
        i, f, o, g, c, tc, h = kept[t]
        dh = dh + d_states[t]
        dc = dc + dh * o * (1 - tc * tc)
        dz = dz_all[t]
        dz[:, :HIDDEN] = dc * g * i * (1 - i)
        dz[:, HIDDEN : 2 * HIDDEN] = dc * c * f * (1 - f)
        dz[:, 2 * HIDDEN : 3 * HIDDEN] = dh * tc * o * (1 - o)
        dz[:, 3 * HIDDEN :] = dc * i * (1 - g * g)
        du += h.T @ dz
        dc = dc * f
        dh = dz @ u.T
    flat = dz_all.reshape(-1, 4 * HIDDEN)
    return x.reshape(-1, x.shape[2]).T @ flat, du, flat.sum(axis=0)


def _read(x: np.ndarray, model: dict[str, np.ndarray], d: str, h: np.ndarray, c: np.ndarray, first: np.ndarray) -> np.ndarray:
    """(time, batch) scores of one direction over a chunk; h and c (batch, hidden) are carried on in place.

    At step t only the columns from first[t] on have a block, so padding never moves a state."""
    pre, u, v = x @ model["w" + d] + model["b" + d], model["u" + d], model["v" + d]
    out = np.zeros(x.shape[:2], np.float32)
    for t in range(len(x)) if d == "f" else range(len(x) - 1, -1, -1):
        k = first[t]
        z = pre[t, k:] + h[k:] @ u
        s = _sigmoid(z[:, : 3 * HIDDEN])
        c[k:] = s[:, HIDDEN : 2 * HIDDEN] * c[k:] + s[:, :HIDDEN] * np.tanh(z[:, 3 * HIDDEN :])
        h[k:] = s[:, 2 * HIDDEN :] * np.tanh(c[k:])
        out[t, k:] = h[k:] @ v
    return out


def probabilities(model: dict[str, np.ndarray], pages: list[list]) -> list[np.ndarray]:
    """The probability of "main text" of each block; pages come by rising number of blocks and are read in chunks of time."""
    sizes = np.array([len(p) for p in pages])
    out = [np.full(n, model["v0"], np.float32) for n in sizes]
    for d in "fb":
        h, c = np.zeros((len(pages), HIDDEN), np.float32), np.zeros((len(pages), HIDDEN), np.float32)
        starts = range(0, max(sizes, default=0), CHUNK)
        for a in starts if d == "f" else reversed(starts):
            b, lead = min(a + CHUNK, sizes[-1]), np.searchsorted(sizes, a, side="right")
            x = np.zeros((b - a, len(pages) - lead, INPUT), np.float32)
            for j, page in enumerate(pages[lead:]):
                own = vectors(page, a, b)
                x[: len(own), j] = own
            scores = _read(x, model, d, h[lead:], c[lead:], np.searchsorted(sizes[lead:], np.arange(a, b), side="right"))
            for j, n in enumerate(sizes[lead:], lead):
                out[j][a:b] += scores[: n - a, j - lead]
    return [_sigmoid(z) for z in out]


def train(pages: int = 2500, epochs: int = 8, seed: int = 6) -> dict[str, np.ndarray]:
    """Fit by Adam on invented pages; padding comes first in reverse reading and has no input, as in use."""
    rnd, gen = random.Random(seed), np.random.default_rng(seed)
    data = []
    for _ in range(pages):
        page, labels = training_page(rnd)
        blocks = blocks_of(page)
        data.append((vectors(blocks), np.array([label_of(labels, t) for _, t, _ in blocks], np.float32)))
    shape = lambda *s: (gen.normal(size=s) * 0.15).astype(np.float32)
    model = {k + d: shape(*s) for d in "fb" for k, s in (("w", (INPUT, 4 * HIDDEN)), ("u", (HIDDEN, 4 * HIDDEN)), ("b", (4 * HIDDEN,)), ("v", (HIDDEN,)))} | {"v0": np.zeros((), np.float32)}
    first, second, step = {k: np.zeros_like(v) for k, v in model.items()}, {k: np.zeros_like(v) for k, v in model.items()}, 0
    data.sort(key=lambda d: len(d[1]))
    groups = [data[i : i + 20] for i in range(0, len(data), 20)]
    for epoch in range(epochs):
        rnd.shuffle(groups)
        for group in groups:
            steps = max(len(y) for _, y in group)
            x, y, m = np.zeros((steps, len(group), INPUT), np.float32), np.zeros((steps, len(group)), np.float32), np.zeros((steps, len(group)), np.float32)
            for k, (v, lab) in enumerate(group):
                x[: len(lab), k], y[: len(lab), k], m[: len(lab), k] = v, lab, 1
            fore, kf = _forward(x, model["wf"], model["uf"], model["bf"])
            back, kb = _forward(x[::-1], model["wb"], model["ub"], model["bb"])
            back = back[::-1]
            dz = (_sigmoid(fore @ model["vf"] + back @ model["vb"] + model["v0"]) - y) * m / m.sum()
            grad = {"vf": np.einsum("tb,tbh->h", dz, fore), "vb": np.einsum("tb,tbh->h", dz, back), "v0": dz.sum()}
            grad["wf"], grad["uf"], grad["bf"] = _backward(x, model["wf"], model["uf"], kf, dz[:, :, None] * model["vf"])
            grad["wb"], grad["ub"], grad["bb"] = _backward(x[::-1], model["wb"], model["ub"], kb, dz[::-1, :, None] * model["vb"])
            step += 1
            rate = 0.01 if epoch < epochs - 3 else 0.003
            for k, g in grad.items():
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.99 * second[k] + 0.01 * g * g
                model[k] = (model[k] - rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
    return model


#: Words by which layouts name their parts, for the training grammar.
MENU = "nav menu navbar navigation topnav breadcrumb breadcrumbs toc links pagination pager tabs".split()
HEAD = "header masthead banner topbar branding logo site-header".split()
FOOT = "footer foot bottom copyright site-footer colophon legal".split()
SIDE = "sidebar aside widget related recommended popular trending rail secondary tags archive share social".split()
NOTICE = "cookie notice consent banner alert popup modal gdpr newsletter subscribe paywall promo warning message".split()
ADVERT = "ad ads advert advertisement sponsor sponsored adsbox promo banner commercial".split()
COMMENT = "comments comment discussion replies responses disqus reply thread respond".split()
MAIN = "article content post entry story main body text post-content entry-content article-body page-content".split()
FORM = "search login signup contact form subscribe".split()


#: Words that layouts write in their parts, for the training grammar.
CUES = (
    "cookies cookie consent accept reject privacy policy preferences subscribe newsletter inbox email signup unsubscribe "
    "advertisement sponsored advert offer discount sale buy shop cart checkout deal coupon "
    "reply replied replies comment comments commented posted says upvote flag share tweet "
    "copyright reserved rights terms imprint sitemap contact login register account password search menu home "
    "related trending popular recommended categories tags archives follow"
).split()


def _prose(rnd: random.Random, most: int, cued: float = 0.0) -> str:
    def word() -> str:
        return "".join(rnd.choice("a e i o u th er on an re st en ch le de ou é ü ß ñ ti nd ing".split()) for _ in range(rnd.randint(1, 4)))

    style = rnd.random()
    n = max(1, int(most * rnd.random() ** 2))
    ws = [word() for _ in range(n)]
    if rnd.random() < cued:
        for _ in range(rnd.randint(1, 2 + n // 3)):
            ws[rnd.randrange(n)] = rnd.choice(CUES)
    if style < 0.08:
        return " ".join(w.upper() + "!!" for w in ws)
    if style < 0.16:
        return " ".join(w + rnd.choice(("###", "***", "%%%", "$$$", " |", "&amp;")) for w in ws)
    return " ".join(w + rnd.choice(("", "", "", "", "", ",", ".")) for w in ws).capitalize() + rnd.choice((".", ".", "", "!"))


def training_page(rnd: random.Random) -> tuple[str, dict[str, float]]:
    """An invented page and the label of each of its block texts (1: main text)."""
    labels: dict[str, float] = {}

    def text(label: float, most: int) -> str:
        while True:
            raw = _prose(rnd, most, 0.03 if label else 0.5)
            if rnd.random() < 0.1:
                raw += rnd.choice((" &copy; x", " &middot; x", " &amp; x", " &#233;"))
            seen = " ".join(html.unescape(raw).split())
            if labels.get(seen, label) == label:
                labels[seen] = label
                return raw

    def wrap(names: list[str], inner: str, tags: str = "div div div section ul") -> str:
        tag, name = rnd.choice(tags.split()), rnd.choice(names) + rnd.choice(("", "", "-wrap", " box", "-1", "-list"))
        return f'<{tag} {rnd.choice(("class", "class", "id"))}="{name}">{inner}</{tag}>'

    def menu() -> str:
        items = "".join(f'<li><a href="/{k}">{text(0, 3)}</a></li>' for k in range(rnd.randint(2, 8)))
        return f"<nav><ul>{items}</ul></nav>" if rnd.random() < 0.5 else wrap(MENU, f"<ul>{items}</ul>" if rnd.random() < 0.7 else items.replace("li>", "span>"), "div nav")

    def header() -> str:
        inner = f"<{(h := rnd.choice(('h1', 'p', 'div', 'span')))}>{text(0, 5)}</{h}>" + (menu() if rnd.random() < 0.4 else "")
        return f"<header>{inner}</header>" if rnd.random() < 0.5 else wrap(HEAD, inner)

    def footer() -> str:
        inner = "".join(f"<p>{text(0, 14)}</p>" for _ in range(rnd.randint(1, 3))) if rnd.random() < 0.5 else text(0, 14)
        return f"<footer>{inner}</footer>" if rnd.random() < 0.6 else wrap(FOOT, inner)

    def aside() -> str:
        inner = f"<h3>{text(0, 4)}</h3>" * (rnd.random() < 0.6) + "".join(rnd.choice(("<p>{}</p>", '<li><a href="#">{}</a></li>', "<div>{}</div>")).format(text(0, 20)) for _ in range(rnd.randint(1, 4)))
        return f"<aside>{inner}</aside>" if rnd.random() < 0.4 else wrap(SIDE, inner)

    def notice() -> str:
        return wrap(NOTICE, f"<p>{text(0, 25)}</p>" if rnd.random() < 0.6 else text(0, 25)) + (f"<button>{text(0, 2)}</button>" if rnd.random() < 0.3 else "")

    def advert() -> str:
        return wrap(ADVERT, text(0, 15) if rnd.random() < 0.6 else f"<p>{text(0, 15)}</p>")

    def comments() -> str:
        one = lambda: wrap(COMMENT, f"<p>{text(0, 30)}</p>" if rnd.random() < 0.7 else text(0, 30), "div li article")
        return wrap(COMMENT, f"<h3>{text(0, 3)}</h3>" * (rnd.random() < 0.5) + "".join(one() for _ in range(rnd.randint(1, 4))), "div section")

    def form() -> str:
        inner = f'<label>{text(0, 3)}</label><input name="q"><button>{text(0, 2)}</button>' + (f"<select><option>{text(0, 2)}<option>{text(0, 2)}</select>" if rnd.random() < 0.3 else "")
        return f"<form>{inner}</form>" if rnd.random() < 0.7 else wrap(FORM, f"<form>{inner}</form>")

    def article() -> str:
        parts = [f"<{(h := rnd.choice(('h1', 'h1', 'h2')))}>{text(1, 10)}</{h}>"] if rnd.random() < 0.85 else []
        for _ in range(rnd.randint(1, 12)):
            kind = rnd.random()
            if kind < 0.62:
                body = text(1, 80)
                parts.append(f"<p><b>{body}<br>" if rnd.random() < 0.12 else f"<p>{body}" + "</p>" * (rnd.random() < 0.9))
            elif kind < 0.70:
                parts.append(f"<h{(k := rnd.randint(2, 4))}>{text(1, 7)}</h{k}>")
            elif kind < 0.77:
                parts.append(f"<{(t := rnd.choice(('ul', 'ol')))}>" + "".join(f"<li>{text(1, 15)}</li>" for _ in range(rnd.randint(1, 5))) + f"</{t}>")
            elif kind < 0.83:
                shape = rnd.choice(("<blockquote><p>{}</p></blockquote>", "<blockquote>{}</blockquote>", "<pre>{}</pre>", "<div>{}</div>", "<dl><dd>{}</dd></dl>"))
                parts.append(shape.format(text(1, 30)))
            elif kind < 0.86:
                parts.append("<table>" + "".join("<tr>" + "".join(f"<td>{text(1, 4)}</td>" for _ in range(2)) + "</tr>" for _ in range(rnd.randint(1, 3))) + "</table>")
            elif kind < 0.88:
                parts.append(f'<figure><img src="x"><figcaption>{text(1, 10)}</figcaption></figure>')
            else:
                parts.append(rnd.choice((advert, aside, notice, form))())
        inner = "".join(parts)
        how = rnd.random()
        if how < 0.45:
            return f"<article>{inner}</article>"
        if how < 0.6:
            return f"<main>{inner}</main>" if rnd.random() < 0.5 else f"<main><article>{inner}</article></main>"
        return wrap(MAIN, inner, "div div section") if how < 0.95 else inner

    top = [f for f, p in ((header, 0.4), (menu, 0.7), (notice, 0.25), (advert, 0.4), (form, 0.2), (aside, 0.15)) if rnd.random() < p]
    low = [f for f, p in ((aside, 0.3), (comments, 0.35), (advert, 0.2), (notice, 0.15), (form, 0.15), (menu, 0.1)) if rnd.random() < p]
    rnd.shuffle(top)
    rnd.shuffle(low)
    body = "".join(f() for f in top) + article() + "".join(f() for f in low) + (footer() if rnd.random() < 0.8 else "")
    title = f"<title>{text(0, 10)}</title>" if rnd.random() < 0.8 else ""
    if rnd.random() < 0.3:
        body = f'<div id="{rnd.choice(("page", "wrapper", "container", "app", "root"))}">{body}</div>'
    return f"<!DOCTYPE html><html><head>{title}<script>var x = '<p>';</script></head><body>{body}" + "</body></html>" * (rnd.random() < 0.9), labels


def label_of(labels: dict[str, float], text: str) -> float:
    """The label of a block's text; blocks that inline markup has run together count by the main text in them."""
    return labels[text] if text in labels else float(any(y and x in text for x, y in labels.items()))


_model: dict[str, dict[str, np.ndarray]] = {}


def model() -> dict[str, np.ndarray]:
    if not _model:
        _model["x"] = train()
    return _model["x"]


def label_pages(weights: dict[str, np.ndarray], pages: list[list]) -> list[np.ndarray]:
    """For each list of blocks, which are main text. Pages of like length are read together."""
    out: list = [np.zeros(0, bool)] * len(pages)
    order = sorted((i for i, p in enumerate(pages) if p), key=lambda i: len(pages[i]))
    for k in range(0, len(order), 128):
        group = order[k : k + 128]
        for i, p in zip(group, probabilities(weights, [pages[i] for i in group]), strict=True):
            out[i] = p >= 0.5
    return out


def _extract(weights: dict[str, np.ndarray]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                pages = [blocks_of(x.as_py() or "") for x in part.column(2)]
                marks = label_pages(weights, pages)
                texts = ["\n\n".join(t for (_, t, _), m in zip(p, own, strict=True) if m) for p, own in zip(pages, marks, strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return run


def main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    cols = pages[id_col].cast("long").alias("page_id"), pages[url_col].cast("string").alias("url"), pages[html_col].cast("string").alias("html")
    return pages.select(*cols).mapInArrow(_extract(model()), "page_id long, url string, text string, n_chars long")


def op3(spark, sf_dir):
    return main_text(table(spark, sf_dir, "pages"))
