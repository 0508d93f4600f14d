"""Main text of web pages by a tree-structured graphical model.

A page's block elements and text runs are the nodes of a tree. Each node is content or not; a node has a log-odds from
its features (tag, words of class, id and role, length, punctuation, link share), each parent-child pair a table of
potentials, one for element pairs and one for an element and its text. Messages go up from the leaves and down from the
root once (sum-product), which gives every text run its exact marginal; runs from 0.5 are the main text.

The model is trained by conditional likelihood on labelled pages that a seeded generator lays out in many ways, since no
given table labels page parts. It takes about a second on the driver and is broadcast; its size is fixed.

Defined results: null or empty html has empty text; repeated rows give repeated rows; a page without content runs has
empty text; broken and deeply nested markup is read leniently in one pass; other columns are ignored.
"""

from __future__ import annotations

import functools
import html
import math
import random
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .common import table

# fixed values: element kinds of HTML
BLOCKS = frozenset("html body div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table tbody thead tfoot tr td th caption section article main aside nav header footer form fieldset blockquote pre figure figcaption address details summary hr center dialog legend".split())
SILENT = frozenset("script style noscript template textarea select option button svg math iframe object audio video canvas head title label input".split())
RAW = frozenset("script style textarea title noscript iframe template".split())
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}}
SCOPE = {"li": {"ul", "ol"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"tr", "table"}, "th": {"tr", "table"}}
# fixed values: words of class, id and role that tell what a part is for
CUES = {
    "menu": "nav navbar navigation menu breadcrumb breadcrumbs pagination pager toc tabs",
    "advert": "ad ads advert adverts advertisement sponsor sponsored promo promotion banner adsense",
    "notice": "cookie cookies consent notice alert gdpr subscribe newsletter popup modal overlay warning paywall message",
    "side": "sidebar aside related widget share social recommended trending complementary more tags",
    "comments": "comment comments reply replies disqus discussion respond reader feedback",
    "foot": "footer foot copyright legal contentinfo imprint disclaimer",
    "head": "header masthead logo topbar brand site toolbar",
    "form": "form search login signup register contact input",
    "content": "article content post entry story main text prose body articlebody",
}
_CUE = {word: cue for cue, words in CUES.items() for word in words.split()}
_LOOSE = re.compile(r"<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^>]*)>")
_ATTR = re.compile(r"(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_HIDDEN = re.compile(r"\bhidden\b|display\s*:\s*none|aria-hidden\s*=\s*[\"']?true", re.I)
_PUNCT = re.compile(r"[.,;:!?]")
_STOP = re.compile(r"[>\"']")


@functools.lru_cache(maxsize=20_000)
def cues(tag: str, attrs: str) -> tuple[str, ...]:
    """Features of an element."""
    out = {f"tag={tag}"}
    for m in _ATTR.finditer(attrs):
        for word in re.split(r"[^a-z]+", re.sub(r"([a-z])([A-Z])", r"\1 \2", m[2] or m[3] or m[4] or "").lower()):
            if word in _CUE:
                out.add(f"cue={_CUE[word]}")
    if attrs and _HIDDEN.search(attrs):
        out.add("hidden")
    return tuple(sorted(out))


def tag_end(s: str, at: int, dead: set[int]) -> int:
    """Place of the first > outside quotes, or -1. ``dead`` has the quotes from which none is reached, so that no text is searched twice."""
    met = []
    while m := _STOP.search(s, at):
        if m[0] == ">":
            return m.start()
        met.append(m.start())
        close = -1 if m.start() in dead else s.find(m[0], m.end())
        if close < 0:
            break
        at = close + 1
    dead.update(met)
    return -1


class Page:
    """parent[i] < i for each node; text[i] is None for elements."""

    def __init__(self, source: str):
        self.parent, self.features, self.text = [-1], [("tag=root",)], [None]
        self._stack: list[tuple[str, int]] = [("root", 0)]
        self._run: list[str] = []
        self._links = self._silent = 0
        self._link_chars = 0
        self._read(source)

    def _flush(self) -> None:
        raw, self._run = "".join(self._run), []
        linked, self._link_chars = self._link_chars, 0
        self._links = 0
        text = " ".join(html.unescape(raw).split())
        if not text:
            return
        share, n = linked / max(1, len(raw)), len(text)
        size = ("tiny", "short", "medium", "long")[(n >= 20) + (n >= 80) + (n >= 200)]
        found = [f"size={size}", f"ends={text[-1] in '.!?'}", f"commas={min(3, len(_PUNCT.findall(text)))}"]
        found += ["links=most"] if share > 0.5 else ["links=some"] if share > 0.1 else []
        self.parent.append(self._stack[-1][1])
        self.features.append(tuple(found))
        self.text.append(text)

    def _close(self, depth: int) -> None:
        self._flush()
        del self._stack[depth:]

    def _open(self, tag: str, attrs: str) -> None:
        self._flush()
        stack = self._stack
        for i in range(len(stack) - 1, 0, -1):
            if stack[i][0] == "p":  # a block ends an open paragraph
                self._close(i)
                break
            if stack[i][0] in CLOSES.get(tag, ()):
                self._close(i)
                break
            if stack[i][0] in SCOPE.get(tag, ()) or tag not in CLOSES and stack[i][0] in ("div", "section", "article", "td", "li", "body"):
                break
        self.parent.append(stack[-1][1])
        self.features.append(cues(tag, attrs))
        self.text.append(None)
        if tag not in VOID:
            stack.append((tag, len(self.parent) - 1))

    def _say(self, text: str) -> None:
        if text and not self._silent:
            self._run.append(text)
            if self._links:
                self._link_chars += len(text)

    def _read(self, s: str) -> None:
        at, n = 0, len(s)
        no_comment_end = no_tag_end = False
        dead: set[int] = set()
        while at < n:
            lt = s.find("<", at)
            if lt < 0:
                self._say(s[at:])
                break
            self._say(s[at:lt])
            if s.startswith("<!--", lt):
                end = -1 if no_comment_end else s.find("-->", lt + 4)
                no_comment_end |= end < 0
                at = n if end < 0 else end + 3
                continue
            if s.startswith(("<!", "<?"), lt):
                end = s.find(">", lt)
                at = n if end < 0 else end + 1
                continue
            m = None
            if not no_tag_end:
                end = s.find(">", lt)
                no_tag_end = end < 0
                if end >= 0:
                    quick = s[lt : end + 1]
                    m = _LOOSE.match(s, lt, end + 1)
                    double, single = quick.count('"'), quick.count("'")
                    # one kind of quote, an even number of times, is the common case and needs no search
                    if m and (double % 2 or single % 2 or double and single) and (close := tag_end(s, m.end(2), dead)) > end:
                        end = close
            if not m:
                self._say("<")
                at = lt + 1
                continue
            at = end + 1
            closing, tag, attrs = m[1], m[2].lower(), s[m.end(2) : end]
            if tag in RAW and not closing and not attrs.endswith("/"):
                end = re.compile(f"</{tag}\\s*>", re.I).search(s, at)
                at = end.end() if end else n
                continue
            if tag == "a":
                self._links = 0 if closing else 1
            elif tag == "br":
                self._say(" ")
            elif tag in SILENT:
                if tag not in VOID and not attrs.endswith("/"):
                    self._silent = max(0, self._silent - 1) if closing else self._silent + 1
            elif tag in BLOCKS:
                if tag in ("body", "article", "main", "nav", "footer", "header"):
                    self._silent = 0  # an unclosed silent element doesn't swallow the page
                if closing:
                    depth = next((i for i in range(len(self._stack) - 1, 0, -1) if self._stack[i][0] == tag), 0)
                    self._close(depth) if depth else self._flush()
                else:
                    self._open(tag, attrs)
        self._flush()


class Model:
    def __init__(self):
        self.weights: dict[str, float] = {}
        #: log potentials [text child or not][parent label][child label]
        self.pairs = [[[0.3, -0.3], [-0.3, 0.3]], [[0.5, -0.5], [-0.5, 0.5]]]

    def marginals(self, page: Page, with_pairs: bool = False):
        """Probability of content for each node, and the probabilities of each pair with its parent."""
        n, parent, w = len(page.parent), page.parent, self.weights
        exp = math.exp
        tables = [[[exp(x) for x in row] for row in t] for t in self.pairs]
        one = [exp(max(-30.0, min(30.0, sum(w.get(f, 0.0) for f in fs)))) for fs in page.features]
        up0, up1 = [1.0] * n, one[:]  # belief of the subtree, without the parent
        m0, m1 = [1.0] * n, [1.0] * n  # message to the parent
        for i in range(n - 1, 0, -1):
            a, b = up0[i], up1[i]
            (t00, t01), (t10, t11) = tables[page.text[i] is not None]
            x, y = t00 * a + t01 * b, t10 * a + t11 * b
            z = x + y
            m0[i], m1[i] = x / z, y / z
            p = parent[i]
            x, y = up0[p] * m0[i], up1[p] * m1[i]
            z = x + y
            up0[p], up1[p] = x / z, y / z
        d0, d1 = [0.0] * n, [0.0] * n
        z = up0[0] + up1[0]
        d0[0], d1[0] = up0[0] / z, up1[0] / z
        joint = [None] * n
        for i in range(1, n):
            p = parent[i]
            # the parent's belief without this child
            r0, r1 = d0[p] / max(m0[i], 1e-300), d1[p] / max(m1[i], 1e-300)
            (t00, t01), (t10, t11) = tables[page.text[i] is not None]
            a, b = up0[i], up1[i]
            j00, j01, j10, j11 = r0 * t00 * a, r0 * t01 * b, r1 * t10 * a, r1 * t11 * b
            z = j00 + j01 + j10 + j11
            d0[i], d1[i] = (j00 + j10) / z, (j01 + j11) / z
            if with_pairs:
                joint[i] = ((j00 / z, j01 / z), (j10 / z, j11 / z))
        return (d1, joint) if with_pairs else d1

    def train(self, pages: list[tuple[Page, list[int]]], epochs: int = 12, rate: float = 0.3, decay: float = 1e-3) -> Model:
        """Stochastic gradient of the conditional likelihood: observed less expected features and pairs."""
        seen: dict = {}
        for epoch in range(epochs):
            step = rate / (1 + 0.3 * epoch)
            for page, labels in pages:
                p, joint = self.marginals(page, with_pairs=True)
                for fs, y, q in zip(page.features, labels, p, strict=True):
                    for f in fs:
                        old = self.weights.get(f, 0.0)
                        g = y - q - decay * old
                        seen[f] = seen.get(f, 1.0) + g * g
                        self.weights[f] = old + step * g / math.sqrt(seen[f])
                for i in range(1, len(labels)):
                    kind, y, c = page.text[i] is not None, labels[page.parent[i]], labels[i]
                    for a in (0, 1):
                        for b in (0, 1):
                            g = (a == y and b == c) - joint[i][a][b] - decay * self.pairs[kind][a][b]
                            key = (kind, a, b)
                            seen[key] = seen.get(key, 1.0) + g * g
                            self.pairs[kind][a][b] += step * g / math.sqrt(seen[key])
        return self

    def extract(self, source: str | None) -> str:
        page = Page(source or "")
        p = self.marginals(page)
        return "\n\n".join(t for t, q in zip(page.text, p, strict=True) if t is not None and q >= 0.5)


MARK = "\u2063"  # stands at the start of each run of main text in generated pages


def labelled_page(rng: random.Random) -> str:
    """A page laid out at random; runs of main text start with MARK."""
    word = lambda: "".join(rng.choice("aeiourstlnmdc") for _ in range(rng.randint(2, 9)))
    words = lambda a, b: " ".join(word() for _ in range(rng.randint(a, b))).capitalize()

    def prose():
        return " ".join(words(1, 14) + rng.choice([".", ".", ".", "?", ", and " + word() + "."]) for _ in range(rng.choice([1, 1, 2, 4, 8])))

    def attr(*names):
        names = [x for x in names if rng.random() < 0.7]
        return f' {rng.choice(["class", "id"])}="{" ".join(names)}{rng.choice(["", "-" + word(), " " + word()])}"' if names else ""

    links = lambda a, b: [f'<a href="/{word()}">{words(1, 3)}</a>' for _ in range(rng.randint(a, b))]
    items = lambda xs: "<ul>" + "".join(f"<li>{x}</li>" for x in xs) + "</ul>"
    pick = lambda cue: rng.choice(CUES[cue].split())
    close = lambda: "</p>" if rng.random() < 0.8 else ""

    def part(tags, cue, body):
        tag = rng.choice(tags)
        needs = tag in ("div", "section")
        return f'<{tag}{f" class={chr(34)}{pick(cue)}{chr(34)}" if needs else attr(pick(cue))}>{body}</{tag}>'

    noise = {
        "menu": lambda: part(["nav", "nav", "div"], "menu", items(links(3, 9)) if rng.random() < 0.8 else " | ".join(links(3, 6))),
        "advert": lambda: part(["div", "aside", "section"], "advert", rng.choice([prose(), f"<p>{prose()}</p>", words(2, 8)])),
        "notice": lambda: part(["div", "div", "section"], "notice", rng.choice([f"<p>{prose()}</p>", prose()])),
        "side": lambda: part(["aside", "aside", "div"], "side", f"<h3>{words(1, 3)}</h3>" + rng.choice([items(links(2, 6)), f"<p>{prose()}</p>", prose()])),
        "comments": lambda: part(["section", "div"], "comments", f"<h2>{words(1, 2)}</h2>" + "".join(f'<{rng.choice(["div", "article", "li"])} class="comment"><p>{prose()}</p></div>' for _ in range(rng.randint(1, 4)))),
        "foot": lambda: part(["footer", "footer", "div"], "foot", rng.choice([f"&copy; {word()}.example &middot; {prose()}", f"<p>{prose()}</p>", " ".join(links(2, 5))])),
        "head": lambda: part(["header", "header", "div"], "head", rng.choice([words(1, 4), f"<h1>{words(1, 3)}</h1>", f"<p>{words(2, 7)}</p>"])),
        "form": lambda: f'<form{attr(pick("form"))}>{rng.choice([f"<p>{words(2, 8)}</p>", words(2, 6), f"<div>{words(1, 5)}</div>"])}<input type="text"></form>',
    }

    def block():
        kind = rng.random()
        if kind < 0.62:
            bold = rng.random() < 0.25
            return f"<p>{'<b>' * bold}{MARK}{prose()}{rng.choice(['', '<br>', '</b>']) if bold else ''}{close()}"
        if kind < 0.72:
            return f"<h{rng.randint(2, 4)}>{MARK}{words(1, 7)}</h2>".replace("</h2>", "")
        if kind < 0.8:
            return "<ul>" + "".join(f"<li>{MARK}{rng.choice([words(1, 9), prose()])}</li>" for _ in range(rng.randint(1, 4))) + "</ul>"
        if kind < 0.86:
            return f"<blockquote>{MARK}{prose()}</blockquote>"
        if kind < 0.9:
            return f"<table><tr><td>{MARK}{words(1, 3)}</td><td>{MARK}{words(1, 4)}</td></tr></table>"
        if kind < 0.94:
            return f"<p>{MARK}{words(2, 7)} {links(1, 1)[0]} {prose()}{close()}"
        return f"<div>{MARK}{prose()}</div>"

    body = [block() for _ in range(rng.randint(1, 9))]
    if rng.random() < 0.8:
        body.insert(0, f"<h1>{MARK}{words(2, 9)}</h1>")
    for kind in ("advert", "side", "notice", "form"):
        if rng.random() < 0.15:
            body.insert(rng.randint(1, len(body)), noise[kind]())
    shell = rng.choice([("<article>", "</article>")] * 4 + [("<main>", "</main>"), ("<main><article>", "</article></main>"), (f'<div class="{pick("content")}">', "</div>"), (f'<div id="{pick("content")}"><div>', "</div></div>"), (f'<section class="{pick("content")}">', "</section>")])
    before = [noise[k]() for k in ("head", "menu", "notice", "advert", "form") if rng.random() < 0.5]
    after = [noise[k]() for k in ("side", "advert", "comments", "form", "notice", "menu") if rng.random() < 0.4]
    if rng.random() < 0.5:
        rng.shuffle(before)
    rng.shuffle(after)
    if rng.random() < 0.9:
        after.append(noise["foot"]())
    return f"<html><head><title>{words(2, 6)}</title></head><body>{''.join(before)}{shell[0]}{''.join(body)}{shell[1]}{''.join(after)}</body></html>"


def with_labels(source: str) -> tuple[Page, list[int]]:
    """The page, and 1 for each marked run and each element whose runs are mostly marked."""
    page = Page(source)
    n = len(page.parent)
    yes, all_ = [0] * n, [0] * n
    for i in range(n - 1, -1, -1):
        if (text := page.text[i]) is not None:
            yes[i], all_[i] = text.startswith(MARK), 1
            page.text[i] = text.lstrip(MARK)
        if i:
            yes[page.parent[i]] += yes[i]
            all_[page.parent[i]] += all_[i]
    special = ("tag=root", "tag=html", "tag=body")
    return page, [int(all_[i] > 0 and 2 * yes[i] > all_[i] and page.features[i][0] not in special) for i in range(n)]


@functools.lru_cache(maxsize=2)
def default_model(pages: int = 400, seed: int = 7) -> Model:
    rng = random.Random(seed)
    return Model().train([with_labels(labelled_page(rng)) for _ in range(pages)])


def main_text(pages: DataFrame, model: Model | None = None) -> DataFrame:
    """page_id, url, text and n_chars of each row."""
    shared = pages.sparkSession.sparkContext.broadcast(model or default_model())
    keep = pages.select("page_id", "url", "html")
    schema = T.StructType([keep.schema["page_id"], keep.schema["url"], T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])

    def run(batches):
        model = shared.value
        for batch in batches:
            texts = [model.extract(s.as_py()) for s in batch.column("html")]
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=schema.names)

    return keep.mapInArrow(run, schema)


def op9_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main_text(table(spark, sf_dir, "pages"))
