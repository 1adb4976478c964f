"""Main text of web pages: flat text blocks, classified by a decision tree.

A page is cut into blocks at block-level tags. A block is described by its own
words and link density, those of the blocks before and after it, and what its
open tags say of it (an article, a menu, a notice...). A decision tree, grown on
the small labelled table below, says which blocks are main text. The table has
pages whose tags and names tell, and pages whose names say nothing; and every page
of the first kind is learned from a second time with what its tags say left out.
So the tree goes by the tags where they speak, and else by words and links.

The parse is flat and forgiving: tags need not be closed or nest, the document
need not end, and scripts, styles and comments are never text. It takes time in
proportion to the page: a block's surroundings are known from its innermost open
tag, and a missing end is looked for once.
"""

from __future__ import annotations

import html as entities
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spangraph.llm.common import lean, ship

#: HTML element names.
BLOCK_TAGS = frozenset("address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre search section select summary table tbody td textarea tfoot th thead title tr ul".split())
SILENT_TAGS = frozenset("script style noscript template svg math iframe object canvas audio video head title textarea select".split())
VOID_TAGS = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements that end where the next of their kind begins.
SELF_ENDING = frozenset("p li dt dd tr td th option".split())
#: Elements that hold what isn't main text, unless an article inside them says otherwise.
ASIDE_TAGS = frozenset("nav footer aside form dialog menu button search".split())
#: Words of class, id and role that say the same.
ASIDE_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising banner sponsor sponsored promo promotion breadcrumb breadcrumbs comment comments commentlist respond reply replies disqus discussion cookie cookies consent gdpr notice notification alert "
    "footer copyright legal header masthead topbar menu nav navbar navigation navigate pager pagination related recommended recommendations popular trending share sharing social sidebar side widget signup subscribe subscription newsletter login signin register "
    "search searchbox modal popup overlay toolbar tags tagcloud complementary contentinfo navigation form dialog skip rail aside outbrain taboola".split()
)
MAIN_WORDS = frozenset("article articlebody main content post entry story body text maincontent postcontent entrycontent articlecontent postbody".split())
HEAD_WORDS = frozenset("header masthead".split())
_NAME = re.compile(r"[a-z]+|[A-Z][a-z]*|[0-9]+")
_ATTRIBUTE = re.compile(r"""\b(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>"']+))""", re.I)
_HIDDEN = re.compile(r"""\bhidden\b(?!\s*=\s*["']?false)|aria-hidden\s*=\s*["']?true|display\s*:\s*none""", re.I)
_MARKUP = re.compile(r"""<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^<>"']|"[^"]*"|'[^']*'|["'])*?)(?:>|(?=<)|\Z)""", re.S)
_FEATURES = ("words", "link", "words_before", "link_before", "words_after", "link_after", "aside", "main", "head")


@dataclass
class Block:
    """A run of text between block-level tags."""

    text: str
    words: int
    link_words: int
    aside: bool
    main: bool
    head: bool

    @property
    def link(self) -> float:
        return self.link_words / self.words if self.words else 0.0


def _says(name: str, attributes: str) -> tuple[bool, bool, bool]:
    """Whether a tag opens something beside the text, the main text, or a page header."""
    words: set[str] = set()
    for m in _ATTRIBUTE.finditer(attributes):
        value = m[2] or m[3] or m[4] or ""
        for token in value.split():
            words.add(token.lower().replace("-", "").replace("_", ""))
            words.update(x.lower() for x in _NAME.findall(token))
    head = name == "header" or bool(words & HEAD_WORDS)
    aside = name in ASIDE_TAGS or bool((words - HEAD_WORDS) & ASIDE_WORDS)
    main = name in ("article", "main") or bool(words & MAIN_WORDS) and not aside and name in ("div", "section", "td")
    return aside, main and not aside, head


def blocks(page: str) -> list[Block]:
    """The page's non-empty text blocks, in order."""
    out: list[Block] = []
    text: list[str] = []
    links: list[str] = []
    stack: list[tuple[str, bool, bool, bool, bool]] = []  # name; inside it: hidden, main, and since the last main aside, head
    open_: dict[str, int] = {}
    endless: set[str] = set()
    in_link, at, n = False, 0, len(page)

    def cut(k: int) -> None:
        for x in stack[k:]:
            open_[x[0]] -= 1
        del stack[k:]

    def end_of(name: str, start: int) -> re.Match | None:
        """The next end tag; one that isn't there isn't there later either."""
        if name in endless:
            return None
        found = re.compile(rf"</{re.escape(name)}\s*>", re.I).search(page, start)
        if not found:
            endless.add(name)
        return found

    def close() -> None:
        if text:
            said = " ".join(entities.unescape("".join(text)).split())
            if said:
                _, hidden, main, aside, head = stack[-1] if stack else ("", False, False, False, False)
                words = len(said.split())
                linked = min(words, len(entities.unescape(" ".join(links)).split()))
                out.append(Block(said, words, linked, aside or hidden, main, head and not main))
            text.clear()
            links.clear()

    while at < n:
        m = _MARKUP.search(page, at)
        piece = page[at : m.start()] if m else page[at:]
        if piece:
            text.append(piece)
            if in_link:
                links.append(piece)
        if not m:
            break
        at = m.end()
        if m.end() == m.start():
            at += 1
        if m[0].startswith("<![CDATA["):
            continue
        if not m[2]:
            continue
        name, closing = m[2].lower(), bool(m[1])
        if name in SILENT_TAGS and not closing:
            if name in ("head", "title", "select", "textarea"):
                close()
            if not m[3].rstrip().endswith("/"):
                end = end_of(name, at)
                if end:
                    at = end.end()
                elif name == "head":
                    end = re.compile(r"<body\b", re.I).search(page, at)
                    at = end.start() if end else at
                else:
                    at = n if name in ("script", "style", "textarea", "title") else at
            continue
        if name == "br":
            text.append(" ")
            continue
        if name == "a":
            in_link = not closing
            continue
        if name in BLOCK_TAGS:
            close()
            in_link = False
            if closing:
                if open_.get(name):
                    k = len(stack) - 1
                    while stack[k][0] != name:
                        k -= 1
                    cut(k)
            elif name not in VOID_TAGS and name not in SELF_ENDING and name not in ("body", "html") or (_ATTRIBUTE.search(m[3]) or _HIDDEN.search(m[3])) and name not in ("body", "html"):
                if name in SELF_ENDING and open_.get(name):
                    for k in range(len(stack) - 1, -1, -1):
                        if stack[k][0] == name:
                            cut(k)
                            break
                        if stack[k][0] not in SELF_ENDING or stack[k][0] == "tr":
                            break
                aside, main, head = _says(name, m[3])
                _, hidden, in_main, in_aside, in_head = stack[-1] if stack else ("", False, False, False, False)
                secret = bool(_HIDDEN.search(m[3]))
                if secret:
                    aside = main = head = False
                starts_main = main and not aside
                stack.append((name, hidden or secret, in_main or starts_main, not starts_main and (in_aside or aside), not starts_main and (in_head or head and not aside and not main)))
                open_[name] = open_.get(name, 0) + 1
            elif name in SELF_ENDING:
                while stack and stack[-1][0] == name:
                    cut(len(stack) - 1)
    close()
    return out


def features(found: list[Block]) -> np.ndarray:
    """A row per block, columns as ``_FEATURES`` names them."""
    none = Block("", 0, 0, False, False, False)
    rows = []
    for i, b in enumerate(found):
        p, q = found[i - 1] if i else none, found[i + 1] if i + 1 < len(found) else none
        rows.append((b.words, b.link, p.words, p.link, q.words, q.link, b.aside, b.main, b.head))
    return np.array(rows, float).reshape(-1, len(_FEATURES))


@dataclass
class Tree:
    """A node of the decision tree; a leaf has no feature."""

    keep: bool
    feature: int = -1
    limit: float = 0.0
    low: Tree | None = None
    high: Tree | None = None

    def says(self, row: np.ndarray) -> bool:
        node = self
        while node.feature >= 0:
            node = node.low if row[node.feature] <= node.limit else node.high
        return node.keep


def grow(x: np.ndarray, y: np.ndarray, depth: int = 12, least: int = 6, first: tuple[int, ...] = ()) -> Tree:
    """Grow a tree by Gini impurity; ties take the first feature and limit.

    While a split by a feature of ``first`` gains, the best of these is taken.
    """
    leaf = Tree(bool(y.mean() >= 0.5))
    if depth == 0 or y.min() == y.max():
        return leaf
    cut = None
    for some in (first, range(x.shape[1])):
        best = len(y) * 2 * y.mean() * (1 - y.mean()) - 1e-9
        for f in some:
            values = np.unique(x[:, f])
            for limit in (values[1:] + values[:-1]) / 2:
                low = x[:, f] <= limit
                if min(low.sum(), (~low).sum()) < least:
                    continue
                impurity = sum(s.sum() * 2 * y[s].mean() * (1 - y[s].mean()) for s in (low, ~low))
                if impurity < best - 1e-9:
                    best, cut = impurity, (f, float(limit), low)
        if cut is not None:
            break
    if cut is None:
        return leaf
    f, limit, low = cut
    return Tree(leaf.keep, f, limit, grow(x[low], y[low], depth - 1, least, first), grow(x[~low], y[~low], depth - 1, least, first))


_W = "words that stand for a plain sentence of some length which people read to its end".split()


def _say(n: int) -> str:
    return " ".join(_W[i % len(_W)] for i in range(n))


def _menu(n: int) -> str:
    return "<ul>" + "".join(f'<li><a href="/{i}">{_W[i % len(_W)]}</a></li>' for i in range(n)) + "</ul>"


def _titles(n: int) -> str:
    return "<ul>" + "".join(f'<li><a href="/{i}">{_say(6 + i)}</a></li>' for i in range(n)) + "</ul>"


def labelled_pages() -> list[tuple[str, str]]:
    """The small labelled table: pages, and for each block in order + (keep) or - (drop)."""
    p = lambda *ns: "".join(f"<p>{_say(n)}</p>" for n in ns)
    return [
        (f"<body><nav>{_menu(6)}</nav><div class=ad>{_say(9)}</div><article><h1>{_say(7)}</h1>{p(40, 3, 25, 1, 60)}</article><footer>{_say(8)}</footer>", "-" * 7 + "++++++" + "-"),
        (f"<header>{_menu(4)}<p>{_say(5)}</p></header><main><h1>{_say(5)}</h1>{p(30, 12, 2)}<aside>{p(20)}{_menu(3)}</aside>{p(33)}</main><footer>{_menu(3)}{p(14)}</footer>", "-" * 5 + "++++" + "-" * 4 + "+" + "-" * 4),
        (f'<div id="header">{_say(3)}</div><div id="menu">{_menu(5)}</div><div class="post"><h2>{_say(6)}</h2>{p(45, 8, 70)}</div><div id="sidebar">{p(25, 12)}{_menu(4)}</div><div class="comments">{p(18, 30, 5)}</div><div id="footer">{_say(12)}</div>', "-" * 6 + "++++" + "-" * 6 + "---" + "-"),
        (f'<div class="cookie-notice">{p(22)}<button>{_say(1)}</button></div><article>{p(35, 20)}<ul><li>{_say(6)}</li><li>{_say(9)}</li></ul>{p(28)}<div class="share">{_menu(3)}</div></article>', "--" + "+++++" + "---"),
        (f"<table><tr><td>{_menu(8)}</td><td><p>{_say(50)}<p>{_say(30)}<p>{_say(65)}</td></tr></table><p><a href=/>{_say(2)}</a> <a href=/x>{_say(3)}</a></p>", "-" * 8 + "+++" + "-"),
        (f"<h1>{_say(6)}</h1>{p(42, 18, 5, 38)}<form>{_say(4)}<p>{_say(10)}</p></form>", "+" * 5 + "--"),
        (f"<body>{p(24, 31, 44)}<div>{_menu(7)}</div>", "+++" + "-" * 7),
        (f"<body>{_titles(5)}<h1>{_say(6)}</h1>{p(28, 4, 33)}<div>{_titles(6)}</div>", "-" * 5 + "++++" + "-" * 6),
        (f'<article>{p(22, 3)}<ul><li><a href="/a">{_say(7)}</a></li><li><a href="/b">{_say(9)}</a></li></ul><p><a href="/c">{_say(8)}</a></p></article>', "+++++"),
        (f'<main>{p(3, 2, 1, 4)}<blockquote>{_say(15)}</blockquote><pre>{_say(10)}</pre></main><div role="contentinfo">{_say(11)}</div>', "++++++" + "-"),
        (f'<article><h1>{_say(4)}</h1><p><a href="/a">{_say(6)}</a></p>{p(26)}<p>{_say(5)} <a href="/b">{_say(7)}</a></p>{p(2)}</article><div class="related">{_menu(5)}</div>', "+++++" + "-" * 5),
        (f'<div class="newsletter">{p(16)}</div><div class="banner">{_say(30)}</div><article>{p(9, 5)}<section id="comments"><h3>{_say(2)}</h3>{p(40, 22)}</section></article>', "--" + "++" + "---"),
        *((f"<body><p>{_say(n)}", "+") for n in (1, 2, 3, 5, 7, 9, 11, 14)),
    ]


def plain_pages(number: int = 150, seed: int = 17) -> list[tuple[str, str]]:
    """More of the table: pages by rule, in which names say nothing, or lie, or tell.

    Lengths come from a fixed sequence. A page has a menu (linked or not), a title,
    paragraphs long and short, now and then readers' comments (who, what, an
    answer link), titles of other pages, and a last line of small print.
    """
    rng = random.Random(seed)
    pages = []
    for k in range(number):
        told = k % 3 == 0
        tag = lambda name, plain: name if told else plain
        box = lambda: rng.choice(["div", 'div class="c7"', 'div id="x12"', 'section class="row"'])
        parts, signs = [], ""

        def add(opening: str, blocks_: list[str], sign: str) -> None:
            nonlocal signs
            parts.append(f"<{opening}>" + "".join(blocks_) + f"</{opening.split()[0]}>")
            signs += sign * len(blocks_)

        p = lambda n, name="p": f"<{name}>{_say(n)}</{name}>"
        link = lambda n: f'<p><a href="/{n}">{_say(n)}</a></p>'
        linked = told or rng.random() < 0.6
        add(tag("nav", box()), [link(rng.randint(1, 2)) if linked else p(rng.randint(1, 2)) for _ in range(rng.randint(4, 8))], "-")
        beside = lambda: add(rng.choice(['div class="advert"', "aside", 'div class="notice"', 'div id="sidebar"', "form"]), [p(rng.choice([rng.randint(1, 12), rng.randint(5, 90)])) for _ in range(rng.randint(1, 2))], "-")
        if told and rng.random() < 0.6:
            beside()
        lengths = [rng.choice([rng.randint(1, 8), rng.randint(14, 60), rng.randint(14, 60), rng.randint(40, 220)]) if told else rng.choice([rng.randint(14, 60), rng.randint(40, 220)]) for _ in range(rng.randint(2, 9))]
        if not told and len(lengths) > 3:
            lengths[1 + k % (len(lengths) - 2)] = rng.randint(1, 9)  # a short one among long ones
        add(tag("article", box()), [p(rng.randint(3, 14), "h1"), *map(p, lengths)] if rng.random() < 0.8 or not told else [*map(p, lengths)], "+")
        if told and rng.random() < 0.5:  # something between two parts of the text
            beside()
            add("article", [p(rng.choice([rng.randint(1, 12), rng.randint(8, 150)])) for _ in range(rng.randint(1, 4))], "+")
        if rng.random() < 0.6:
            for _ in range(rng.randint(1, 4)):
                add('div class="comment"' if told else box(), [p(rng.randint(1, 3)), p(rng.randint(8, 90) if told else rng.randint(8, 45)), link(1)], "-")
        if rng.random() < 0.6:
            add(tag("aside", box()), [link(rng.randint(4, 9)) for _ in range(rng.randint(3, 6))], "-")
        add(tag("footer", box()), [p(rng.randint(4, 12))], "-")
        pages.append(("<body>" + "".join(parts), signs))
    return pages


#: The features that tags and names give; the others need no names.
TOLD = tuple(_FEATURES.index(x) for x in ("aside", "main", "head"))


def labelled_blocks(pages: list[tuple[str, str]] | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Features and labels of the blocks of labelled pages, the table's by default."""
    x, y = [], []
    for page, signs in labelled_pages() + plain_pages() if pages is None else pages:
        found = blocks(page)
        if len(found) != len(signs):
            raise ValueError(f"{len(found)} blocks, {len(signs)} labels")
        x.append(features(found))
        y.append([c == "+" for c in signs])
    return np.concatenate(x), np.concatenate(y)


def untold(x: np.ndarray) -> np.ndarray:
    """Features without what tags and names say."""
    x = x.copy()
    x[:, TOLD] = 0
    return x


def train() -> Tree:
    """The tree of the labelled table, each block with and without what its tags say: first by that, then by the rest."""
    x, y = labelled_blocks()
    return grow(np.concatenate([x, untold(x)]), np.concatenate([y, y]).astype(float), first=TOLD)


def main_text(page: str | None, tree: Tree) -> str:
    """The blocks that the tree keeps, one a line."""
    if not page:
        return ""
    found = blocks(page)
    return "\n".join(b.text for b, row in zip(found, features(found)) if tree.says(row))


def extracted(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(id, url, text, n_chars) of every row; n_chars counts code points.

    Null, empty or textless html gives the empty text. Null and repeated ids give
    rows like others. An empty table gives no rows. Other columns are ignored.
    """
    ship(pages.sparkSession)
    tree = train()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(page.as_py(), tree) for page in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["id", "url", "text", "n_chars"])

    rows = pages.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"))
    return rows.mapInArrow(lean(run), "id long, url string, text string, n_chars long").withColumnsRenamed({"id": id_col, "url": url_col})
