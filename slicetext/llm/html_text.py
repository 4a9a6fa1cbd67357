"""Main text of web pages: flat text blocks judged by a small decision tree.

A page is read once, tag by tag, into blocks: runs of text between tags that break a
line, with the character references decoded and white space made single. Each block
knows how many words it has, what share of them are in links, the same of the blocks
before and after, and what is around it: a heading, a main element, a page header,
an element for other matter (menus, asides, footers, forms, what is hidden), and
whether the nearest telling class name or id is one of main text or of other matter.
A tree over these numbers decides; it is grown by Gini impurity on the blocks of
the small table of :func:`labelled`, short pages put together here whose wanted blocks
are marked: with and without semantic elements, with telling, unknown and misleading names.

Names are read by their first and last part (``cookie-banner``, ``ad-slot``), but not
those that tell a state (``has-sidebar``, ``no-comments``), and main text further in
overrides what is said further out. Names alone don't reject anything; they are one
number of the tree's.

Defined cases: null and empty pages give an empty text; unclosed, overlapping and stray
tags are read as they come (a block element closes an open paragraph, an end tag closes
back to its start); a tag whose quotes don't close ends at the next angle bracket, one
without that takes the rest of the page; scripts, styles, comments and the head are
never text; a page of any length and depth is read whole, in time that grows with its
length; repeated rows give the same text; a null id or address is kept; extra columns
are not read.
"""

from __future__ import annotations

import html
import random
import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, replace
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicetext.functions.text import spread

START = re.compile(r"<(?:!--|[!?]|(/?)([a-zA-Z][a-zA-Z0-9:-]*))")
CLOSE = re.compile(r"""(?:[^'">]++|"[^"]*+"|'[^']*+')*+>""")
ATTRIBUTE = re.compile(r"""([a-zA-Z_:][\w:.-]*+)(?:\s*+=\s*+("[^"]*"|'[^']*'|[^\s"'>]++))?""")
BLANK = re.compile(r"\s+")
HIDDEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden")

#: Elements inside a line; any other tag ends a block.
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark meter output picture q ruby rb rp rt s samp small source span strike strong sub sup time tt u var wbr".split())
#: Elements whose content is no text.
SILENT = frozenset("script style noscript template head title svg math iframe object embed canvas audio video map select option textarea datalist button".split())
#: Of those, the ones whose content holds no tags.
RAW = frozenset("script style textarea title iframe noscript".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Start tags that end an open paragraph.
CLOSES_P = frozenset("address article aside blockquote div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())

#: What elements and roles say about the text in them.
MAIN, HEADER, FORM, BESIDE = "main", "header", "form", "beside"
ELEMENTS = {"article": MAIN, "main": MAIN, "header": HEADER, "form": FORM, "fieldset": FORM} | dict.fromkeys("nav menu footer aside dialog".split(), BESIDE)
ROLES = {"main": MAIN, "article": MAIN, "banner": HEADER, "form": FORM, "search": FORM} | dict.fromkeys("navigation menu menubar contentinfo complementary alert dialog alertdialog".split(), BESIDE)
#: Telling first or last parts of class names and ids.
MAIN_NAMES = frozenset("article content post story entry body text main".split())
OTHER_NAMES = frozenset(
    "nav navbar navigation menu breadcrumb breadcrumbs toc pagination pager toolbar header masthead banner topbar footer copyright legal colophon sidebar side aside related recommended widget widgets "
    "popular trending share social sharing search login signup subscribe newsletter register cookie cookies consent gdpr notice alert popup modal overlay disclaimer "
    "ad ads advert adverts advertisement sponsor sponsored promo promoted promotion comment comments disqus replies respond".split()
)
#: First parts of names that tell a state.
STATES = frozenset("no not has have with without is hide show".split())

#: Features that are numbers; the others are flags.
N_NUMBERS = 6
FEATURES = ("words", "linked", "words before", "linked before", "words after", "linked after", "heading", "main element", "main name", "header", "beside", "other name")


@dataclass(frozen=True)
class Around:
    """What the open elements say, innermost first where they disagree."""

    heading: bool = False
    main: bool = False
    named: bool = False
    header: bool = False
    form: bool = False
    beside: bool = False
    other: bool = False
    silent: bool = False
    wanted: bool = False


@dataclass
class Block:
    text: str
    words: int
    linked: int
    around: Around


def told(value: str) -> str | None:
    """Whether names are of main text, of other matter, or neither."""
    found = None
    for name in value.split():
        parts = re.findall(r"[a-z]+", re.sub(r"([a-z])([A-Z])", r"\1-\2", name).lower())
        if parts and parts[0] not in STATES:
            if parts[-1] in OTHER_NAMES or parts[0] in OTHER_NAMES:
                return "other"
            if parts[-1] in MAIN_NAMES or parts[0] in MAIN_NAMES:
                found = "main"
    return found


@lru_cache(maxsize=4096)
def inside(out: Around, name: str, attributes: str) -> Around:
    """What is around the text of a block element of this start tag."""
    kinds, names, unseen = {ELEMENTS.get(name)}, None, False
    for key, value in ATTRIBUTE.findall(attributes) if attributes and not attributes.isspace() else ():
        key, value = key.lower(), value.strip("\"'")
        if key == "role":
            kinds.add(ROLES.get(value.lower()))
        elif key in ("class", "id") and name not in ("body", "html"):
            names = "other" if "other" in (names, said := told(value)) else said or names
        elif key in ("hidden", "aria-hidden") and value.lower() != "false" or key == "style" and HIDDEN.search(value.lower()):
            unseen = True
    main = MAIN in kinds
    if main or names == "main":  # main text further in: what wraps it says no more
        out = replace(out, form=False, other=False, header=False, main=out.main or main, named=out.named or names == "main")
    return replace(
        out, heading=out.heading or name in HEADINGS, header=out.header or HEADER in kinds, form=out.form or FORM in kinds, beside=out.beside or BESIDE in kinds or unseen, other=out.other or names == "other",
        silent=out.silent or name in SILENT, wanted=out.wanted or "data-wanted" in attributes,
    )


def blocks(page: str | None) -> list[Block]:
    """The text blocks of a page, in page order."""
    out: list[Block] = []
    stack: list[tuple[str, Around]] = [("", Around())]
    places: defaultdict[str, list[int]] = defaultdict(list)  # of open block elements in the stack, by name
    parts: list[str] = []
    linked: list[str] = []
    link = 0  # depth at which a link is open
    page = page or ""
    at, size, strict = 0, len(page), True

    def flush() -> None:
        if parts:
            text = BLANK.sub(" ", html.unescape("".join(parts))).strip()
            if text:
                out.append(Block(text, len(text.split()), len(html.unescape(" ".join(linked)).split()), stack[-1][1]))
            parts.clear()
            linked.clear()

    def close(depth: int) -> None:
        nonlocal link
        while len(stack) > depth:
            places[stack.pop()[0]].pop()
        if link > len(stack):
            link = 0

    while at < size:
        tag = START.search(page, at)
        said = page[at : tag.start() if tag else size]
        if said and not stack[-1][1].silent:
            parts.append(said)
            if link:
                linked.append(said)
        if not tag:
            break
        at = tag.end()
        name = (tag[2] or "").lower()
        if not name:
            end = page.find("-->" if tag[0] == "<!--" else ">", at)
            at = size if end < 0 else end + (3 if tag[0] == "<!--" else 1)
            continue
        end = CLOSE.match(page, at) if strict else None
        strict = strict and end is not None  # a page with open quotes is read without regard to them from there on
        stop = end.end() - 1 if end else page.find(">", at)
        attributes, at = (page[at:stop], stop + 1) if stop >= 0 else ("", size)
        if name in INLINE:
            if name == "a":
                link = 0 if tag[1] else len(stack)
            elif name == "br":
                parts.append(" ")
            continue
        flush()
        if tag[1]:
            if places[name]:
                close(places[name][-1])
        elif name not in VOID and not attributes.endswith("/"):
            top = stack[-1][0]
            if name in CLOSES_P and top == "p" or name == "li" and top == "li":
                close(len(stack) - 1)
            places[name].append(len(stack))
            stack.append((name, inside(stack[-1][1], name, attributes)))
            if name in RAW:
                end = re.compile(rf"</{name}\s*>", re.I).search(page, at)
                at = end.end() if end else size
                close(len(stack) - 1)
    flush()
    return out


def features(found: list[Block]) -> list[tuple[float, ...]]:
    shares = [min(1.0, b.linked / b.words) for b in found]
    rows = []
    for i, b in enumerate(found):
        before = (found[i - 1].words, shares[i - 1]) if i else (0, 0.0)
        after = (found[i + 1].words, shares[i + 1]) if i + 1 < len(found) else (0, 0.0)
        a = b.around
        beside = a.beside or a.form
        rows.append((b.words, shares[i], *before, *after, a.heading, a.main and not beside and not a.other, a.named and not beside and not a.other, a.header, beside, a.other))
    return rows


# --- the labelled table -----------------------------------------------------------

SAID = "time year people way day man thing woman life child world school state family student group country problem hand part place case week company system program question work government number night point home water room mother area money fact month lot right study book eye job word business issue side kind head house service friend father power hour game line end member law car city community name president team minute idea body back parent face others level office door health person art war history party result change morning reason research girl guy moment air teacher force education".split()
SHORT, LONG = (1, 2, 3, 5, 8), (12, 18, 26, 40, 60, 95)
#: How an article is wrapped (start and end tag), with names of every kind.
WRAPPERS = (
    ("<article>", "</article>"), ("<main>", "</main>"), ("<article class=x2>", "</article>"), ("<main id=m>", "</main>"), ("<div role=main>", "</div>"), ("<article>", "</article>"), ("<div class=content>", "</div>"), ("<div id=story-text>", "</div>"), ("<div class='post-body x1'>", "</div>"), ("<div class=q7>", "</div>"), ("<div>", "</div>"), ("", ""), ("<td class=c2>", "</td>"),
    ("<div class='has-sidebar'>", "</div>"), ("<div class=no-comments>", "</div>"), ("<div class=with-ads><article>", "</article></div>"), ("<div class=page-header><main>", "</main></div>"), ("<form id=page><div class=entry>", "</div></form>"), ("<section class=widget><div class=article>", "</div></section>"),
    ("<div class=story-tags-test>", "</div>"), ("<section>", "</section>"),
)


@lru_cache(maxsize=1)
def labelled(pages: int = 360, seed: int = 5) -> list[str]:
    """Short pages whose wanted blocks are in an element marked ``data-wanted``, every wrapper in turn."""
    rng = random.Random(seed)

    def say(n: int) -> str:
        return " ".join(rng.choices(SAID, k=n)).capitalize() + rng.choice(".,?!") * (n > 6)

    def links(n: int) -> str:
        return rng.choice((" ", " | ", "</p><p>", "<li>")).join(f"<a href=/{i}>{say(rng.choice((1, 1, 2, 4)))}</a>" for i in range(n))

    def piece() -> str:
        n = rng.choice(SHORT if rng.random() < 0.3 else LONG)
        kind = rng.random()
        if kind < 0.08:
            return f"<h2>{say(rng.choice(SHORT[1:]))}</h2>"
        if kind < 0.16:
            return f"<ul><li>{say(n)}</li><li>{say(rng.choice(SHORT))}</li></ul>"
        if kind < 0.22:
            return f"<blockquote>{say(n)}</blockquote>"
        if kind < 0.3:
            return f"<p><a href=x>{say(n)}</a></p>"
        if kind < 0.38:
            share = rng.choice((0.2, 0.5, 0.7, 0.85))
            return f"<p>{say(max(1, round(n * (1 - share))))} <a href=x>{say(max(1, round(n * share)))}</a></p>"
        return f"<p>{say(n)}</p>"

    def other(within: bool) -> str:
        """Matter that isn't wanted, told by an element, a name, or its links and place alone."""
        n = rng.choice((*SHORT, *LONG))
        return rng.choice((
            *(() if within else (f"<div>{links(5)}</div>", f"<div class=u{n}>{links(6)}</div>")), f"<nav>{links(4)}</nav>", f"<aside><p>{say(n)}</p>{links(2)}</aside>", f"<form><p>{say(n)}</p></form>", f"<div class={rng.choice(('ad', 'ad-slot', 'sponsored', 'promo'))}>{say(n)}</div>", f"<div class={rng.choice(('cookie-banner', 'notice', 'site-alert'))}><p>{say(n)}</p></div>",
            f"<section class={rng.choice(('comments', 'comments-list', 'replies'))}><h3>{say(2)}</h3><p>{say(n)}</p><p>{say(rng.choice(LONG))}</p></section>", f"<div id={rng.choice(('sidebar', 'sidebar-left', 'related-posts'))}><p>{say(n)}</p><p>{say(3)}</p></div>", f"<div role=alert>{say(n)}</div>",
            f"<div class=share>{links(3)}</div>", f"<div hidden>{say(n)}</div>",
        ) if within or rng.random() < 0.8 else (f"<header><p>{say(n)}</p><p>{say(2)}</p></header>", f"<footer><p>{say(n)}</p></footer>", f"<div>{links(2)}</div><div>{say(rng.choice(SHORT))}</div><div>{links(3)}</div>"))

    out = []
    for i in range(pages):
        begin, end = WRAPPERS[i % len(WRAPPERS)]
        if rng.random() < 0.2:  # a page of nothing but its text
            out.append(f"{begin}<div data-wanted>{''.join(piece() for _ in range(rng.choice((1, 1, 2, 3))))}</div>{end}")
            continue
        body = "".join(piece() for _ in range(rng.randint(2, 7)))
        title = f"<h1>{say(rng.randint(1, 12))}</h1>" if rng.random() < 0.8 else ""
        if begin in ("<article>", "<main>") and rng.random() < 0.4:
            title = f"<header>{title}<p>{say(6)}</p></header>"
        middle = [f"<div data-wanted>{title}{body}</div>"]
        if rng.random() < 0.5:
            middle += [other(True), f"<div data-wanted>{''.join(piece() for _ in range(rng.randint(1, 4)))}</div>"]
        if rng.random() < 0.3:
            middle.append(other(True))
        before, after = ("".join(other(False) for _ in range(rng.choice((0, 0, 1, 2, 3)))) for _ in range(2))
        foot = rng.choice(("", "", "", f"<footer>{say(7)}</footer>", f"<div>{links(3)}</div><p>{say(4)}</p>", f"<p>{links(2)}</p>"))
        out.append(before + begin + "".join(middle) + end + after + foot)
    return out


Tree = tuple | bool


def grow(rows: list[tuple[float, ...]], wanted: list[bool], depth: int = 9, least: int = 6) -> Tree:
    """A binary tree of ``(feature, limit, low, high)`` by least Gini impurity; the first best split wins.

    A split leaves ``least`` blocks on either side.
    """
    yes = sum(wanted)
    if not depth or yes in (0, len(wanted)):
        return 2 * yes > len(wanted)
    best = None
    for f in range(len(rows[0])):
        order = sorted(range(len(rows)), key=lambda i: rows[i][f])
        k = 0
        for n, (i, j) in enumerate(zip(order, order[1:], strict=False), 1):
            k += wanted[i]
            m = len(rows) - n
            if rows[i][f] == rows[j][f] or min(n, m) < least:
                continue
            impurity = k * (n - k) / n + (yes - k) * (m - yes + k) / m
            if best is None or impurity < best[0] - 1e-9:
                best = (impurity, f, (rows[i][f] + rows[j][f]) / 2)
    if best is None or best[0] >= yes * (len(rows) - yes) / len(rows) - 1e-9:
        return 2 * yes > len(wanted)
    _, f, limit = best
    low, high = ([i for i, r in enumerate(rows) if (r[f] <= limit) == side] for side in (True, False))
    one, other = (grow([rows[i] for i in part], [wanted[i] for i in part], depth - 1, least) for part in (low, high))
    return one if isinstance(one, bool) and one == other else (f, limit, one, other)


@lru_cache(maxsize=1)
def tree() -> Tree:
    """The tree grown on the labelled table."""
    rows, wanted = [], []
    for page in labelled():
        found = blocks(page)
        rows += features(found)
        wanted += [b.around.wanted for b in found]
    return grow(rows, wanted)


def shown(node: Tree, depth: int = 0) -> str:
    """A tree as indented text."""
    if isinstance(node, bool):
        return "  " * depth + ("text" if node else "other") + "\n"
    name = "  " * depth + f"{FEATURES[node[0]]} <= {node[1]:.3g}"
    return f"{name}\n{shown(node[2], depth + 1)}{'  ' * depth}else\n{shown(node[3], depth + 1)}"


def decide(node: Tree, row: tuple[float, ...]) -> bool:
    while not isinstance(node, bool):
        node = node[2] if row[node[0]] <= node[1] else node[3]
    return node


def main_text(page: str | None, grown: Tree | None = None) -> str:
    """The wanted blocks of a page, joined by line feeds."""
    found = blocks(page)
    grown = tree() if grown is None else grown
    return "\n".join(b.text for b, row in zip(found, features(found), strict=True) if decide(grown, row))


def extracted(pages: DataFrame, key: str = "page_id", page: str = "html", keep: tuple[str, ...] = ("url",)) -> DataFrame:
    """``(key, *keep, text, n_chars)`` of every page."""
    columns = [F.col(key).alias("k"), *(F.col(c).alias(f"keep{i}") for i, c in enumerate(keep)), F.col(page).alias("p")]
    chosen = pages.select(*columns)
    names, grown = [key, *keep], tree()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(v.as_py(), grown) for v in batch.column(len(names))]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(names)], pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], [*batch.schema.names[: len(names)], "text", "n_chars"])

    schema = chosen.drop("p").schema.add("text", "string").add("n_chars", "long")
    return chosen.mapInArrow(run, schema).toDF(*names, "text", "n_chars")


def op1_block_tree_text(spark, sf_dir: str) -> DataFrame:
    return extracted(spread(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")))
