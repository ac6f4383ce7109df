"""Main text of web pages: a linear-chain conditional random field over the leaf blocks of the page.

A page is read once into leaf blocks, the runs of text between block-level tags, each with the tags, class and id
words of its ancestors. Features of those ancestors and of the text give every block a score for main text and for
the rest, neighbours add a transition score, and Viterbi decoding labels all blocks at once. The field is trained by
gradient ascent on the labelled pages of `training_pages`, which are drawn from page layouts of our own.

Defined results: a null, empty or tagless html gives the text that its blocks hold, and without any the empty text;
repeated rows give repeated results; ties go to main text; tags, comments and scripts that never end are left out with
all that follows, as browsers do; any page is read in time linear in its size; columns other than id, url and html are
not read.
"""

from __future__ import annotations

import html as entities
import random
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lakecatalog.llm.common import record_batch, slices

NAME = re.compile(r"[a-zA-Z][^\s/>]*")
#: One attribute of a tag from where its name may begin; a name may begin with an equals sign, and quotes count only after one.
ATTRIBUTE = re.compile(r"[\s/]*+([^\s/>][^\s/>=]*+)?+(\s*+=\s*+)?+")
UNQUOTED = re.compile(r"[^\s>]*+")
PIECES = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")
#: How HTML groups its elements.
BLOCKS = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre search section select summary table tbody td tfoot th thead tr ul button label".split())
SILENT = frozenset("script style template noscript svg math iframe object canvas textarea title noembed noframes xmp audio video".split())
RAW = frozenset("script style title textarea xmp noembed noframes".split())
_ENDS = {tag: re.compile(rf"</{tag}(?=[\s/>])", re.I) for tag in SILENT}
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section table ul".split())
P_WALLS = frozenset("td th button caption".split())
#: Open elements that a block's ancestors are told from; deeper ones are only counted, so that no page takes long.
DEEPEST = 96
#: An opening tag ends these open ones, up to the container that they belong to.
IMPLIED = {"li": ({"li"}, {"ul", "ol", "menu", "dir"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select"}), "tbody": ({"tbody", "thead", "tfoot", "tr", "td", "th"}, {"table"})}
SECTIONS = frozenset("article main section nav header footer aside form".split())
MAIN, REST = 0, 1


@dataclass
class Block:
    text: str
    path: tuple[str, ...]
    linked: int


def attributes(html: str, at: int) -> tuple[list[tuple[str, str]], int, bool]:
    """(name, value) of a tag's attributes from `at`, where the tag ends (-1 if it never does), whether it closes itself."""
    found, size = [], len(html)
    while at < size:
        if html[at] == ">":
            return found, at + 1, html[at - 1] == "/"
        one = ATTRIBUTE.match(html, at)
        start, at = at, one.end()
        if one[1] and one[2] and at < size and html[at] != ">":
            if html[at] in "\"'":
                end = html.find(html[at], at + 1)
                if end < 0:
                    return found, -1, False
                found.append((one[1].lower(), html[at + 1 : end]))
                at = end + 1
            else:
                value = UNQUOTED.match(html, at)
                found.append((one[1].lower(), value[0]))
                at = value.end()
        elif at == start:  # a sign that begins no attribute
            at += 1
    return found, -1, False


def tokens(html: str) -> Iterator[tuple[str, str, object]]:
    """("text", piece, None), ("open", name, attributes) and ("close", name, None) in page order.

    The page is read once from left to right, as browsers do: what follows `<` and a letter is a tag up to its `>`,
    where quotes after an equals sign hide one; a tag or comment that never ends is left out with all that follows; a
    `<` before anything else is text. The content of SILENT elements is passed over.
    """
    at, size = 0, len(html)
    while at < size:
        sign = html.find("<", at)
        if sign < 0:
            yield "text", html[at:], None
            return
        if sign > at:
            yield "text", html[at:sign], None
        after = html[sign + 1 : sign + 2]
        if after in ("!", "?") or (after == "/" and not html[sign + 2 : sign + 3].isascii()) or (after == "/" and not html[sign + 2 : sign + 3].isalpha()):
            if html.startswith("<!--", sign):
                end = sign + 4 if html.startswith(">", sign + 4) else html.find("-->", sign + 4)
                at = end + (1 if end == sign + 4 else 3)
            else:
                end = html.find(">", sign + 1)
                at = end + 1
            if end < 0:
                return
            continue
        closes = after == "/"
        name = NAME.match(html, sign + 1 + closes)
        if not name:
            yield "text", "<", None
            at = sign + 1
            continue
        marks, at, alone = attributes(html, name.end())
        if at < 0:
            return
        tag = name[0].lower()
        if closes:
            yield "close", tag, None
            continue
        yield "open", tag, marks
        if tag in SILENT and not (alone and tag not in RAW):
            at = _end_of(html, at, tag)
            if at < 0:
                return


def _end_of(html: str, at: int, tag: str) -> int:
    """Behind the end tag of an element whose content is passed over, or -1."""
    end = _ENDS[tag].search(html, at)
    return attributes(html, end.end())[1] if end else -1


def leaf_blocks(html: str | None) -> list[Block]:
    """The page's runs of text in order; white space inside one is a single space, and empty ones are left out."""
    out: list[Block] = []
    stack: list[tuple[str, str]] = []
    parts: list[str] = []
    open_: Counter = Counter()  # elements on the stack by name, so that what isn't there isn't searched for
    linked, in_link, deeper = 0, 0, 0

    def close() -> None:
        nonlocal linked
        if parts:
            text = " ".join(entities.unescape("".join(parts)).split())
            if text:
                out.append(Block(text, tuple(x for _, x in stack), linked))
            parts.clear()
        linked = 0

    def pop(depth: int) -> None:
        close()
        for name, _ in stack[depth:]:
            open_[name] -= 1
        del stack[depth:]

    def nearest(names: frozenset[str] | set[str], walls: frozenset[str] | set[str] = frozenset()) -> int:
        """The depth of the innermost open element of these names, -1 if there is none or a wall stands before it."""
        if any(open_[n] > 0 for n in names):
            for d in range(len(stack) - 1, -1, -1):
                if stack[d][0] in names:
                    return d
                if stack[d][0] in walls:
                    break
        return -1

    for kind, name, marks in tokens(html or ""):
        if kind == "text":
            parts.append(name)
            if in_link:
                linked += len(name.strip())
        elif kind == "open":
            if name in SILENT:
                if name not in ("svg", "math"):
                    parts.append(" ")
                continue
            if name == "a":
                in_link = 1
            elif name == "br":
                parts.append(" ")
            if name not in BLOCKS and name != "head":
                continue
            close()
            if deeper:
                pass
            elif name in CLOSES_P:
                if (d := nearest({"p"}, P_WALLS)) >= 0:
                    pop(d)
            elif name in IMPLIED:
                ends, walls = IMPLIED[name]
                while (d := nearest(ends, walls)) >= 0:
                    pop(d)
                    if name in ("li", "dt", "dd", "td", "th", "option"):
                        break
            in_link = 0
            if name in VOID:
                continue
            if len(stack) == DEEPEST:
                deeper += 1
            else:
                own = " ".join(x.lower() for key, value in marks if key in ("class", "id", "role") for x in PIECES.findall(value))
                stack.append((name, f"{name} {own}" if own else name))
                open_[name] += 1
        else:
            if name == "a":
                in_link = 0
            if name in BLOCKS or name == "head":
                close()
                if deeper:
                    deeper -= 1
                elif (d := nearest({name})) >= 0:
                    pop(d)
    close()
    return out


def path_features(path: tuple[str, ...]) -> list[str]:
    """What the ancestors say: the nearest tag, all tags, their class, id and role words, the nearest section, and the
    words of the nearest ancestor that has any."""
    last = path[-1].split()[0] if path else "none"
    out, section, own = {f"tag={last}"}, "none", []
    for x in path:
        tag, *marks = x.split()
        out.add(f"in={tag}")
        out.update(f"mark={m}" for m in marks)
        section = tag if tag in SECTIONS else section
        own = marks or own
    out.update(f"own={m}" for m in own)
    out.update((f"section={section}", f"section={section}|{last}"))
    return sorted(out)


def text_features(block: Block) -> list[str]:
    text = block.text
    share = block.linked / max(1, len(text))
    n = len(text)
    return [
        "bias",
        "size=" + ("tiny" if n < 15 else "short" if n < 60 else "middle" if n < 200 else "long"),
        "links=" + ("none" if not block.linked else "few" if share < 0.4 else "many" if share < 0.9 else "all"),
        "ends=" + ("stop" if text[-1] in ".!?…\"'»”" else "open"),
        "stops=" + ("0" if (stops := text.count(". ")) == 0 else "1" if stops == 1 else "more"),
        *(["sign"] if text[0] in "©|»›•" or "©" in text else []),
    ]


@dataclass
class Field:
    """Feature weights (MAIN less REST) and transition scores."""

    weights: dict[str, float]
    turn: list[list[float]]
    start: list[float]

    def decode(self, scores: list[float]) -> list[int]:
        """Viterbi: the best labels for blocks with the given scores for MAIN (REST has 0)."""
        if not scores:
            return []
        (mm, mr), (rm, rr) = self.turn
        main, rest = self.start[MAIN] + scores[0], self.start[REST]
        back = []
        for s in scores[1:]:
            from_main, from_rest = main + mm >= rest + rm, main + mr > rest + rr
            back.append((MAIN if from_main else REST, MAIN if from_rest else REST))
            main, rest = (main + mm if from_main else rest + rm) + s, (main + mr if from_rest else rest + rr)
        label = MAIN if main >= rest else REST
        labels = [label]
        for step in reversed(back):
            label = step[label]
            labels.append(label)
        return labels[::-1]


class Extractor:
    def __init__(self, field: Field):
        self.field, self.paths = field, {}

    def text(self, html: str | None) -> str:
        blocks = leaf_blocks(html)
        weight = self.field.weights.get
        scores = []
        for b in blocks:
            known = self.paths.get(b.path)
            if known is None:
                if len(self.paths) > 1 << 16:
                    self.paths.clear()
                known = self.paths[b.path] = sum(weight(f, 0.0) for f in path_features(b.path))
            scores.append(known + sum(weight(f, 0.0) for f in text_features(b)))
        return "\n".join(b.text for b, label in zip(blocks, self.field.decode(scores)) if label == MAIN)


def train(pages: list[list[tuple[Block, int]]], *, epochs: int = 25, rate: float = 0.3, decay: float = 2e-4) -> Field:
    """Maximises the conditional likelihood of the labels: forward-backward gradients, adaptive steps, page by page."""
    names = sorted({f for page in pages for b, _ in page for f in (*path_features(b.path), *text_features(b))})
    at = {f: i for i, f in enumerate(names)}
    data = []
    for page in pages:
        feats = [[at[f] for f in (*path_features(b.path), *text_features(b))] for b, _ in page]
        rows = np.repeat(np.arange(len(feats)), [len(f) for f in feats])
        data.append((np.concatenate(feats).astype(int), rows, np.array([y for _, y in page])))
    w, turn, start = np.zeros(len(names)), np.zeros((2, 2)), np.zeros(2)
    gw, gt, gs = np.full(len(names), 1e-6), np.full((2, 2), 1e-6), np.full(2, 1e-6)
    order = random.Random(1)
    for _ in range(epochs):
        order.shuffle(data)
        for flat, rows, y in data:
            n = len(y)
            emit = np.zeros((n, 2))
            emit[:, MAIN] = np.bincount(rows, weights=w[flat], minlength=n)
            ahead, behind = np.zeros((n, 2)), np.zeros((n, 2))
            ahead[0] = start + emit[0]
            for i in range(1, n):
                ahead[i] = np.logaddexp(ahead[i - 1, 0] + turn[0], ahead[i - 1, 1] + turn[1]) + emit[i]
            for i in range(n - 2, -1, -1):
                v = behind[i + 1] + emit[i + 1]
                behind[i] = np.logaddexp(turn[:, 0] + v[0], turn[:, 1] + v[1])
            whole = np.logaddexp(*ahead[-1])
            single = np.exp(ahead + behind - whole)
            miss = (y == MAIN) - single[:, MAIN]
            grad = np.bincount(flat, weights=miss[rows], minlength=len(names)) - decay * w
            pairs = np.exp(ahead[:-1, :, None] + turn + (emit[1:] + behind[1:])[:, None, :] - whole).sum(axis=0)
            true = np.zeros((2, 2))
            np.add.at(true, (y[:-1], y[1:]), 1)
            first = -single[0]
            first[y[0]] += 1
            for value, sums, g in ((w, gw, grad), (turn, gt, true - pairs - decay * turn), (start, gs, first - decay * start)):
                sums += g * g
                value += rate * g / np.sqrt(sums)
    return Field({f: float(w[i]) for f, i in at.items() if abs(w[i]) > 1e-6}, turn.tolist(), start.tolist())


#: Class words by what they mark on our training pages; a page draws among them, the usual ones more often.
MARKS = {
    "menu": "menu nav navbar navigation topnav breadcrumb breadcrumbs pagination pager tabs toc skip links",
    "header": "header masthead banner topbar branding logo site title tagline",
    "footer": "footer foot bottom copyright legal colophon credits imprint",
    "sidebar": "sidebar sidebar aside widget rail related recommended trending popular secondary complementary more",
    "notice": "notice notice notice cookie consent gdpr alert warning message popup modal overlay toast disclaimer subscribe newsletter paywall info announcement",
    "advert": "ad ad ad ads ads advert advertisement adverts sponsor sponsored promo promotion promoted banner dfp commercial",
    "form": "form search login signup contact newsletter poll survey",
    "comments": "comments comments comment reply replies discussion respond thread disqus feedback reader responses",
    "share": "share social sharing follow buttons tools meta tags byline",
    "main": "main content article post entry story body text page primary single blog",
    "wrap": "container wrapper wrap row col column grid inner outer layout site root app box",
}


def training_pages(n: int = 700, seed: int = 7) -> list[tuple[str, list[str]]]:
    """Labelled pages: (html, the main text's blocks) over layouts of our own, from a fixed seed."""
    rng = random.Random(seed)
    letters = "abcdefghijklmnopqrstuvwxyzéüñ"
    stock = ["".join(rng.choices(letters, k=rng.randint(2, 9))) for _ in range(600)]

    def words(lo: int, hi: int) -> str:
        return " ".join(rng.choices(stock, k=rng.randint(lo, hi)))

    def sentence() -> str:
        return words(1, 18).capitalize() + rng.choice([".", ".", ".", "!", "?", "", ".&amp;"])

    def prose() -> str:
        return " ".join(sentence() for _ in range(rng.choice([1, 1, 2, 3, 6])))

    def marks(kind: str) -> str:
        if rng.random() < 0.15:
            return ""
        chosen = rng.sample(MARKS[kind].split(), k=rng.choice([1, 1, 2]))
        name = rng.choice(["-", "_", " "]).join(chosen) + rng.choice(["", "", "1", "-box", "-wrap"])
        return f' {rng.choice(["class", "class", "id"])}="{name}"'

    def link(lo: int = 1, hi: int = 4) -> str:
        return f'<a href="/{rng.randint(0, 99)}">{words(lo, hi)}</a>'

    def menu() -> str:
        items = "".join(f"<li>{link(1, 2)}</li>" if rng.random() < 0.9 else f"<li>{link(1, 2)}" for _ in range(rng.randint(2, 7)))
        return f"<{(t := rng.choice(['nav', 'nav', 'div', 'ul']))}{marks('menu') if t != 'nav' or rng.random() < 0.4 else ''}>" + (items if t == "ul" else f"<ul>{items}</ul>") + f"</{t}>"

    def plain(kind: str, tags: list[str], body: str) -> str:
        tag = rng.choice(tags)
        mark = marks(kind)
        if not mark and tag in ("div", "section", "p"):
            mark = f' class="{rng.choice(MARKS[kind].split())}"'
        return f"<{tag}{mark}>{body}</{tag}>"

    def paragraphs(k: int) -> str:
        return "".join(f"<p>{prose()}</p>" for _ in range(k))

    def rest(kind: str) -> str:
        if kind == "menu":
            return menu()
        if kind == "header":
            return plain(kind, ["header", "header", "div"], rng.choice([f"<h1>{words(1, 4)}</h1>", f"<p>{words(1, 6)}</p>", link(), words(1, 5)]) + (menu() if rng.random() < 0.4 else ""))
        if kind == "footer":
            return plain(kind, ["footer", "footer", "div"], rng.choice([f"&copy; {words(1, 3)} &middot; {sentence()}", f"<p>{sentence()}</p>", f"<p>&copy; 2024 {words(1, 3)}</p>" + menu(), prose()]))
        if kind == "sidebar":
            return plain(kind, ["aside", "aside", "div"], f"<h{(h := rng.choice('234'))}>{words(1, 3)}</h{h}>" * (rng.random() < 0.6) + rng.choice([menu(), paragraphs(rng.randint(1, 2)), f"<ul>{''.join(f'<li>{sentence()}</li>' for _ in range(3))}</ul>", prose()]))
        if kind == "form":
            return rng.choice([f"<form{marks('form')}><label>{words(1, 3)}</label><input name=q><button>{words(1, 2)}</button>{'<p>' + sentence() + '</p>' if rng.random() < 0.5 else ''}</form>", f"<form><select><option>{words(1, 2)}<option>{words(1, 2)}</select>{words(1, 3)}<textarea>{words(2, 4)}</textarea></form>", plain("form", ["div"], f"<p>{sentence()}</p><button>{words(1, 2)}</button>")])
        if kind == "comments":
            one = lambda: plain("comments", ["div", "li", "article", "section"], rng.choice([f"<b>{words(1, 2)}</b> {prose()}", f"<h4>{words(1, 2)}</h4><p>{prose()}</p>", f"<p>{prose()}</p>", prose()]))
            body = f"<h3>{words(1, 3)}</h3>" * (rng.random() < 0.6) + "".join(one() for _ in range(rng.randint(1, 4)))
            return f"<{(t := rng.choice(['section', 'div', 'ol', 'aside']))} {rng.choice(['class', 'id'])}=\"{rng.choice(['comments', 'comments', 'comment-list', 'discussion', 'replies', 'reader-comments', 'responses'])}\">{body}</{t}>"
        if kind == "share":
            return plain(kind, ["div", "ul", "p"], " ".join(link(1, 1) for _ in range(3)))
        return plain(kind, ["div", "div", "section"] + ["aside"] * (kind == "advert"), rng.choice([sentence(), prose(), link(2, 6), words(2, 8)] + [f"<p>{prose()}</p>"] * 2))

    def article() -> str:
        body = [f"<h1>{words(2, 9)}</h1>"] if rng.random() < 0.85 else []
        for _ in range(rng.choice([1, 2, 3, 5, 8, 14])):
            body.append(rng.choice(
                [f"<p>{prose()}</p>"] * 8 + [f"<p>{prose()}"] * 2 + [f"<p><b>{sentence()}<br>", f"<p><b>{sentence()}</b> {prose()}<br>{prose()}</p>", f"<h2>{words(1, 6)}</h2>", f"<h3>{words(1, 6)}</h3>", f"<blockquote>{prose()}</blockquote>", f"<blockquote><p>{prose()}</p></blockquote>", f"<p>{prose()} {link()} {prose()}</p>", f"<p>{words(1, 3)}</p>", f"<p>{link(2, 6)}</p>",
                 *[f"<ul>{''.join(f'<li>{sentence()}</li>' for _ in range(rng.randint(2, 4)))}</ul>"] * 2, f"<ul>{''.join(f'<li>{rng.choice([sentence(), words(1, 4), link() + words(1, 5)])}</li>' for _ in range(rng.randint(1, 5)))}</ul>", f"<ol>{''.join(f'<li>{sentence()}' for _ in range(rng.randint(1, 4)))}</ol>", f"<pre>{words(3, 20)}</pre>", f"<table><tr><th>{words(1, 2)}</th><td>{words(1, 5)}</td></tr><tr><td>{words(1, 2)}<td>{sentence()}</table>", f"<figure><img src=x><figcaption>{sentence()}</figcaption></figure>", f"<div>{prose()}</div>", f"<section><h2>{words(1, 4)}</h2><p>{prose()}</p></section>", f"<dl><dt>{words(1, 2)}<dd>{sentence()}</dl>"]))
        return "".join(body)

    out = []
    for _ in range(n):
        kind = rng.random()
        mark = marks("main")
        if kind < 0.6:
            open_, close_ = f"<article{mark if rng.random() < 0.4 else ''}>", "</article>"
        elif kind < 0.8:
            open_, close_ = f"<main{mark if rng.random() < 0.4 else ''}>", "</main>"
        else:
            open_, close_ = f'<div class="{rng.choice(MARKS["main"].split())}{rng.choice(["", "-body", "-text", " content"])}">', "</div>"
        if rng.random() < 0.2:
            open_, close_ = "<main>" + open_, close_ + "</main>"
        chunks = [("main", article())]
        for extra in ("advert", "notice", "sidebar", "share", "form", "comments", "menu"):
            if rng.random() < (0.4 if extra in ("advert", "notice") else 0.2):
                chunks.insert(len(chunks) if extra in ("comments", "form", "share") else rng.randint(0, len(chunks)), ("rest", rest(extra)))
                if rng.random() < 0.5 and extra not in ("comments", "share"):
                    chunks.append(("main", article()))
        before = [rest(k) for k in ("menu", "header", "notice", "advert", "sidebar", "form", "share") if rng.random() < 0.45]
        after = [rest(k) for k in ("comments", "sidebar", "advert", "notice", "form", "menu", "footer") if rng.random() < 0.4]
        rng.shuffle(before)
        if rng.random() < 0.6:
            before.insert(0, f"<nav><ul>{''.join(f'<li>{link(1, 1)}</li>' for _ in range(rng.randint(3, 6)))}</ul></nav>")
        if rng.random() < 0.6:
            after.append(f"<footer>&copy; {words(1, 1)}.example.com &middot; {sentence()}</footer>")
        wrap = f"<div{marks('wrap')}>" if rng.random() < 0.4 else ""
        head = f'<!DOCTYPE html><html lang="en"><head><title>{words(2, 6)}</title><style>p{{x:y}}</style><script>var a="</p>";</script></head><body>'
        out.append((head + wrap + "".join(before), open_, chunks, close_, "".join(after)))
    return [_labelled(*page) for page in out]


def _labelled(before: str, open_: str, chunks: list[tuple[str, str]], close_: str, after: str) -> tuple[str, list[str]]:
    """The page, and its main blocks: those that are left when everything else is cut away."""
    page = before + open_ + "".join(c for _, c in chunks) + close_ + after
    marked = before + open_ + "".join(c if kind == "main" else "\x01" for kind, c in chunks)
    start = len(leaf_blocks(before))
    main = [b.text for b in leaf_blocks(marked.replace("\x01", "<hr>"))[start:]]
    return page, main


def labelled_blocks(html: str, main: list[str]) -> list[tuple[Block, int]]:
    """Blocks with their labels; `main` lists the texts of the main blocks in page order."""
    left, out = list(main), []
    for b in leaf_blocks(html):
        if left and b.text == left[0]:
            left.pop(0)
            out.append((b, MAIN))
        else:
            out.append((b, REST))
    return out


def fit(n_pages: int = 700, seed: int = 7) -> Field:
    pages = [labelled_blocks(h, m) for h, m in training_pages(n_pages, seed)]
    return train([p for p in pages if p])


def extract(pages: DataFrame, field: Field, *, page_id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """page_id, url, text, n_chars for every row; no shuffle."""
    shared = pages.sparkSession.sparkContext.broadcast(field)
    schema = pa.schema([("text", pa.string()), ("n_chars", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        extractor = Extractor(shared.value)
        for batch in batches:
            texts = [extractor.text(x) for (part,) in slices(iter([batch.select([2])])) for x in part]
            own = record_batch(schema, [texts, [len(t) for t in texts]])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *own.columns], names=["page_id", "url", "text", "n_chars"])

    kind = pages.schema[page_id].dataType.simpleString()
    rows = pages.select(F.col(page_id).alias("page_id"), F.col(url).alias("url"), F.col(html).alias("html"))
    return rows.mapInArrow(run, f"page_id {kind}, url string, text string, n_chars long")
