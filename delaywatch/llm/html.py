"""HTML extraction by wrappers: union-free regular expressions inferred from the token streams of a host's pages."""

from __future__ import annotations

import html
import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z))*)(?:>|\Z)", re.S)
ATTRIBUTE = re.compile(r"([^\s=/\"'<>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
# Fixed values of HTML: elements without content, with raw content, that stay in a line, and that end an open paragraph.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template iframe noembed noframes textarea title svg math object".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split())
ENDS_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split())
#: Elements that hold no article text.
APART = frozenset("head nav header footer aside form menu button select option dialog script style noscript template iframe svg math object canvas audio video title textarea input label datalist fieldset legend".split())
#: Roles of elements that hold no article text.
APART_ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog alert menu menubar form note status".split())
#: Words in a class or id that speak for an element without article text; the wrapper may say otherwise (see decide).
APART_WORDS = frozenset("ad ads adv advert adverts advertisement advertising adsense adslot banner sponsor sponsored promo promotion nav navbar navigation menu submenu breadcrumb breadcrumbs header masthead topbar footer foot bottombar sidebar side aside rail widget widgets related recommended share sharing social comment comments commentlist respond reply replies discussion disqus cookie cookies consent gdpr notice notices alert modal popup overlay newsletter subscribe subscription signup login search form pagination pager skip toolbar tagcloud".split())
#: Parts of a class or id by which it tells of other elements (has-sidebar, comments-open) and doesn't name its own.
FLAGS = frozenset("has with without no not hide show open closed enabled disabled below above".split())
#: Elements that no class or id makes apart.
KEPT = frozenset("html body main article".split())
CLOSES = {"li": ("li", ("ul", "ol", "menu")), "dt": ("dd dt", ("dl",)), "dd": ("dd dt", ("dl",)), "tr": ("tr td th", ("table",)), "td": ("td th", ("tr", "table")), "th": ("td th", ("tr", "table")), "option": ("option", ("select",))}
MAIN = ("article", "main")
#: Elements whose class words don't part pages.
WHOLE = frozenset("html head body".split())
#: Elements that hold blocks, and titles.
CONTAINERS = frozenset("html body div section center table tbody tr td details".split())
TITLES = frozenset("h1 h2".split())


@dataclass(eq=False)
class Node:
    """An element of a page (kind = tag) or a text ('#'); in a wrapper also a slot, optional or repeated.

    part: of a page's node, what it matches in the wrapper. Of a wrapper's node, over all different pages: pages that
    have it, characters, those in links, links, hashes of what it says on a page (two at most), and what is decided."""

    tag: str
    marks: tuple[str, ...] = ()
    kids: list[Node] = field(default_factory=list)
    text: str = ""
    apart: bool = False
    worded: bool = False
    slot: bool = False
    optional: bool = False
    repeated: bool = False
    part: Node | None = None
    pages: int = 0
    chars: int = 0
    linked: int = 0
    links: int = 0
    said: set[int] = field(default_factory=set)
    fixed: bool = False
    varied: int = 0
    drop: bool = False
    region: bool = False
    where: dict | None = None

    @property
    def key(self) -> tuple:
        return self.tag, () if self.tag in WHOLE else self.marks


def parse(page: str | None) -> Node:
    """Tree of a page's token stream, as deep as the page is. Any input gives one; what is never closed ends with what holds it."""
    root = Node("#root")
    stack, at, page = [root], 0, page or ""
    opened: Counter[str] = Counter()

    def close(k: int) -> None:
        for n in stack[k:]:
            opened[n.tag] -= 1
        del stack[k:]

    while at < len(page):
        m = TOKEN.search(page, at)
        begin = m.start() if m else len(page)
        if begin > at:
            stack[-1].kids.append(Node("#", text=page[at:begin]))
        if not m:
            break
        at = m.end()
        tag = (m[2] or "").lower()
        if not tag:
            continue
        if m[1]:
            if opened[tag] > 0:
                close(next(k for k in range(len(stack) - 1, 0, -1) if stack[k].tag == tag))
            continue
        if tag in ENDS_P and opened["p"] > 0:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == "p":
                    close(k)
                    break
                if stack[k].tag not in INLINE:
                    break
        if tag in CLOSES:
            ends, within = CLOSES[tag]
            if any(opened[t] > 0 for t in ends.split()):
                for k in range(len(stack) - 1, 0, -1):
                    if stack[k].tag in within:
                        break
                    if stack[k].tag in ends.split():
                        close(k)
                        break
        given = {a.lower(): x or y or z or "" for a, x, y, z in ATTRIBUTE.findall(m[3] or "")}
        names = tuple(sorted({w.lower() for w in f"{given.get('class', '')} {given.get('id', '')}".split() if not re.search(r"\d", w)}))
        node = Node(tag, names)
        node.apart = tag in APART or given.get("role", "").lower() in APART_ROLES or "hidden" in given or given.get("aria-hidden", "").lower() == "true" or bool(re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", given.get("style", "").lower()))
        node.worded = tag not in KEPT and any(map(names_apart, names))
        stack[-1].kids.append(node)
        if tag in ("svg", "math") and (m[3] or "").rstrip().endswith("/"):
            continue  # of another language, where a tag may close itself
        if tag in RAW:
            end = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*>?", re.I).search(page, at)
            if end is None and tag in ("title", "textarea"):
                end = re.compile(r"(?=<)").search(page, at)
            at = end.end() if end else len(page)
        elif tag not in VOID and not (m[3] or "").rstrip().endswith("/"):
            stack.append(node)
            opened[tag] += 1
    return root


def names_apart(word: str) -> bool:
    parts = set(re.split(r"[-_]", word))
    return bool(parts & APART_WORDS) and not parts & FLAGS


def copy(node: Node) -> Node:
    """A page as the first wrapper: neighbours of one kind are folded into a repeated group."""
    out = Node(node.tag, node.marks, text=" ".join(node.text.split()), apart=node.apart, worded=node.worded)
    for kid in node.kids:
        kid = copy(kid)
        if kid.tag == "#" and not kid.text:
            continue
        if out.kids and kid.tag != "#" and out.kids[-1].key == kid.key:
            merge(out.kids[-1], kid)
            out.kids[-1].repeated = True
        else:
            out.kids.append(kid)
    return out


def places(kids: list[Node]) -> dict[tuple, list[int]]:
    out: dict[tuple, list[int]] = {}
    for k, n in enumerate(kids):
        out.setdefault(n.key, []).append(k)
    return out


def merge(wrapper: Node, other: Node) -> None:
    """Generalise `wrapper` until it also matches `other`, a wrapper of the same kind of element.

    Texts that differ become a slot. Children are aligned in order: those of the same kind are merged, what only one
    side has becomes optional, and what matches the repeated group before it joins that group."""
    wrapper.repeated |= other.repeated
    wrapper.optional |= other.optional
    wrapper.apart &= other.apart
    if wrapper.tag == "#":
        wrapper.slot |= other.slot or wrapper.text != other.text
        return
    left, out, i = wrapper.kids, [], 0
    where = places(left)
    for n in other.kids:
        found = where.get(n.key, ())
        at = bisect_left(found, i)
        if at == len(found):
            if out and out[-1].key == n.key and n.tag != "#":
                merge(out[-1], n)
                out[-1].repeated = True
            else:
                n.optional = True
                out.append(n)
            continue
        at = found[at]
        for skipped in left[i:at]:
            skipped.optional = True
            out.append(skipped)
        merge(left[at], n)
        out.append(left[at])
        i = at + 1
    for skipped in left[i:]:
        skipped.optional = True
        out.append(skipped)
    wrapper.kids = out


def align(page: Node, wrapper: Node) -> None:
    """Give every node of a page its part of the wrapper, children in order as merge() aligned them."""
    page.part = wrapper
    kids, i = wrapper.kids, 0
    if wrapper.where is None:
        wrapper.where = places(kids)
    for kid in page.kids:
        if kid.tag == "#" and not kid.text.strip():
            continue
        found = wrapper.where.get(kid.key, ())
        if not found:
            continue
        at = bisect_left(found, i)
        if at and found[at - 1] == i - 1 and (kids[i - 1].repeated or at == len(found)):
            at -= 1  # one more of the repeated group
        at = found[min(at, len(found) - 1)]
        align(kid, kids[at])
        i = max(i, at + 1)


def weigh(page: Node) -> None:
    """Add what an aligned page says, part by part, to the evidence of its wrapper."""
    said: dict[Node, list[int]] = {}

    def walk(n: Node, inside: bool) -> tuple[int, int, int, int]:
        """(hash, characters, characters in links, links)"""
        if n.tag == "#":
            text = " ".join(n.text.split())
            got = (hash(text), len(text), len(text) * inside, 0)
        else:
            inside |= n.tag == "a"
            own, chars, linked, links = hash(n.key), 0, 0, int(n.tag == "a")
            for kid in n.kids:
                if kid.part is not None:
                    h, c, x, y = walk(kid, inside)
                    own, chars, linked, links = hash((own, h)), chars + c, linked + x, links + y
            got = (own, chars, linked, links)
        sums = said.setdefault(n.part, [0, 0, 0, 0])
        sums[0] = hash((sums[0], got[0]))
        for k in (1, 2, 3):
            sums[k] += got[k]
        return got

    walk(page, False)
    for part, (h, chars, linked, links) in said.items():
        part.pages += 1
        part.chars += chars
        part.linked += linked
        part.links += links
        if len(part.said) < 2:
            part.said.add(h)


def longest(page: Node) -> str:
    out = ""
    for n in below(page):
        if len(n.text) > len(out) and n.tag == "#":
            out = n.text
    return out


def below(n: Node) -> Iterator[Node]:
    todo = list(n.kids)
    while todo:
        yield (k := todo.pop())
        todo += k.kids


def infer(pages: list[Node]) -> Node:
    """The wrapper of some pages of one host: aligned one after the other, then judged by what all of them say."""
    wrapper = copy(pages[0])
    for page in pages[1:]:
        merge(wrapper, copy(page))
    for page in pages:
        align(page, wrapper)
        weigh(page)
    decide(wrapper, len(pages), len({longest(p) for p in pages}) > 1)
    return wrapper


def decide(wrapper: Node, pages: int, compared: bool) -> None:
    """Mark which parts of a wrapper hold the article (region) and which don't (drop).

    If different pages were compared, the alignment says what is template: parts that say the same on all pages; lists of
    links; and, besides the container with most of the text that varies, other parts that most pages have. Elements that
    HTML itself sets apart are always dropped. Class words drop an element unless it holds the article: a `main`, the longest
    `article`, nine tenths of the text that varies, or all other parts of a page without those. A wrapper of one page, or
    of copies of it, can't tell text from template, so kinds of elements and class words decide there."""

    def judge(n: Node) -> None:
        n.fixed = compared and n.pages == pages and len(n.said) == 1
        n.varied = 0 if n.fixed else max(0, n.chars - n.linked) if n.tag == "#" else 0
        for k in n.kids:
            judge(k)
            n.varied += 0 if k.apart or n.fixed else k.varied

    judge(wrapper)
    if compared and 2 * wrapper.varied < wrapper.chars and wrapper.varied < sum(n.chars for n in below(wrapper) if n.tag == "#" and n.fixed and not n.linked):
        compared = False  # more is the same than differs: copies of one article
        judge(wrapper)
    settle(wrapper, compared)
    regions = main_region(wrapper, compared)
    for n in regions:
        n.region = True
    if compared:
        for n in regions:
            if n.tag not in MAIN:
                template(n)


def settle(root: Node, compared: bool) -> None:
    """Elements with words of APART_WORDS are dropped, other than those that hold the article."""
    found: list[tuple[str, int, list[Node]]] = []
    holders: list[Node] = []

    def walk(n: Node, above: list[Node]) -> None:
        if n.apart:
            return
        if n.worded:
            above = [*above, n]
            if compared and n.varied and 10 * n.varied >= 9 * root.varied:
                holders.append(n)
        if n.tag in MAIN and (chars := size(n)):
            found.append((n.tag, chars, above))
        for k in n.kids:
            walk(k, above)

    walk(root, [])
    holders += [n for tag, _, above in found if tag == "main" for n in above]
    articles = [(chars, above) for tag, chars, above in found if tag == "article"]
    if articles and all(above for _, above in articles):
        holders += max(articles, key=lambda a: a[0])[1]
    if not found:
        outer = root
        while outer is not None:
            inner = [k for k in outer.kids if size(k)]
            outer = inner[0] if len(inner) == 1 else None
            if outer is not None and outer.worded and any(k.apart or k.worded for k in below(outer)):
                holders.append(outer)
    for n in holders:
        n.worded = False
    root.drop = root.apart
    for n in below(root):
        n.drop = n.apart or n.worded


def size(n: Node) -> int:
    """Characters of a part, over all pages, without what HTML sets apart."""
    if n.apart:
        return 0
    out = n.chars if n.tag == "#" else 0
    for k in n.kids:
        out += size(k)
    return out


def live(n: Node) -> int:
    """Text of a part that varies and isn't dropped."""
    if n.drop:
        return 0
    out = n.varied if n.tag == "#" else 0
    for k in n.kids:
        out += live(k)
    return out


def main_region(wrapper: Node, compared: bool) -> list[Node]:
    """The parts of a wrapper that hold the article.

    `article` or `main` elements outside of dropped parts if there are any with text (that varies, where pages were
    compared). Otherwise the innermost container that has two thirds of the text that varies, on nine tenths of the
    pages that its parent has; without compared pages, the whole."""
    for tag in MAIN:
        found: list[Node] = []

        def walk(n: Node) -> None:
            if n.drop:
                return
            if n.tag == tag:
                if live(n) if compared else kept_size(n):
                    found.append(n)
                return
            for k in n.kids:
                walk(k)

        walk(wrapper)
        if found:
            return found
    n = wrapper
    while compared:
        inner = [k for k in n.kids if k.tag in CONTAINERS and not k.drop and 10 * k.pages >= 9 * n.pages and 3 * live(k) >= 2 * live(n) > 0]
        if not inner:
            break
        for k in n.kids:
            titled = k.tag in TITLES and not k.fixed
            k.drop |= k is not inner[0] and not titled and 2 * k.pages > n.pages and k.tag in CONTAINERS
        n = inner[0]
    return [wrapper]


def kept_size(n: Node) -> int:
    if n.drop:
        return 0
    out = n.chars if n.tag == "#" else 0
    for k in n.kids:
        out += kept_size(k)
    return out


def template(region: Node) -> None:
    """Drop the blocks of a region that say the same on all pages, and its lists of links; never within an article element."""
    for k in region.kids:
        if k.tag in MAIN or k.drop:
            continue
        if k.tag != "#" and k.tag not in INLINE:
            k.drop = k.fixed or (3 * k.linked >= 2 * k.chars > 0 and k.links >= 3 * k.pages)
        if not k.drop:
            template(k)


def expression(node: Node) -> str:
    """A wrapper written as a union-free regular expression."""
    if node.tag == "#":
        return ("#PCDATA" if node.slot else node.text) + ("?" if node.optional else "")
    inner = " ".join(map(expression, node.kids))
    out = inner if node.tag == "#root" else f"<{node.tag}{''.join('.' + m for m in node.marks)}> {inner} </{node.tag}>"
    return f"({out}){'+' if node.repeated else ''}{'?' if node.optional else ''}" if node.repeated or node.optional else out


def extract(page: Node) -> str:
    """Main text of an aligned page, block by block: what its wrapper's regions match there, without dropped parts.

    A page on which no region has text is read whole."""
    for whole in (False, True):
        blocks: list[list[str]] = [[]]
        walk(page, whole, blocks)
        cleaned = (" ".join(html.unescape("".join(b)).split()) for b in blocks)
        if out := " ".join(b for b in cleaned if b):
            return out
    return ""


def walk(n: Node, inside: bool, blocks: list[list[str]]) -> None:
    if n.apart or n.part is not None and n.part.drop:
        blocks.append([])
        return
    inside |= n.part is not None and n.part.region
    if n.tag == "#":
        if inside:
            blocks[-1].append(n.text)
        return
    if n.tag not in INLINE:
        blocks.append([])
    for kid in n.kids:
        walk(kid, inside, blocks)
    if n.tag not in INLINE:
        blocks.append([])


def texts(pages: list[str | None]) -> list[str]:
    """Main texts of some pages of one host, read through the wrapper that they have in common."""
    import sys

    limit = sys.getrecursionlimit()
    sys.setrecursionlimit(max(limit, 10_000 + 8 * max((p.count("<") for p in pages if p), default=0)))
    try:
        trees = {p: parse(p) for p in dict.fromkeys(p or "" for p in pages)}
        infer([t for p, t in trees.items() if p] or list(trees.values()))
        return [extract(trees[p or ""]) if p else "" for p in pages]
    finally:
        sys.setrecursionlimit(limit)


#: Hosts of more than one batch that are broadcast at most, a hash and a number each; with more, the table is joined by a shuffle.
MANY_HOSTS = 200_000


def extract_pages(pages: DataFrame, key: str = "page_id", url: str = "url", page: str = "html", batch: int = 64) -> DataFrame:
    """Main text of every page: (key, url, text, n_chars).

    A wrapper is inferred for each batch of about `batch` pages of one host; it decides which parts are the article, and
    each page of the batch is read through it. Pages of a host are dealt to its batches by hash of key, html and place in the
    table, so that a hot host, or a page that is repeated very often, is many tasks and no page is left out. Html is
    shuffled once. Null html and pages without article give an empty text. Null or odd urls form one host. Pages cut
    off anywhere are read as far as they go, nested as deep as they are. Repeated rows are pages of their own; equal
    pages of a batch count as one for its wrapper. Other columns aren't read."""
    rows = pages.select(F.col(key).alias("k"), F.col(url).cast("string").alias("u"), F.col(page).cast("string").alias("h"))
    rows = rows.withColumn("host", F.xxhash64(F.lower(F.coalesce(F.regexp_extract("u", r"^[A-Za-z][\w+.-]*://([^/?#]*)", 1), F.lit("")))))
    large = rows.groupBy("host").agg(F.count("*").alias("n")).where(F.col("n") > batch).select(F.col("host").alias("of"), F.ceil(F.col("n") / batch).alias("batches"))
    large = materialize(large, "html-hosts")
    if large.limit(MANY_HOSTS + 1).count() <= MANY_HOSTS:
        large = F.broadcast(large)
    dealt = F.xxhash64("k", "h", F.monotonically_increasing_id())
    rows = rows.withColumn("deal", dealt).join(large, rows.host == F.col("of"), "left").withColumn("b", F.pmod("deal", F.coalesce("batches", F.lit(1))))
    kind = rows.schema["k"].dataType.simpleString()

    def run(group):
        import pandas as pd

        group = group.sort_values(["k", "u"], na_position="first", kind="stable")
        found = texts([h if isinstance(h, str) else None for h in group["h"]])
        return pd.DataFrame({"k": group["k"], "u": group["u"], "text": found, "n_chars": list(map(len, found))})

    done = rows.select("host", "b", "k", "u", "h").groupBy("host", "b").applyInPandas(run, f"k {kind}, u string, text string, n_chars long")
    return done.select(F.col("k").alias(key), F.col("u").alias(url), "text", "n_chars")
