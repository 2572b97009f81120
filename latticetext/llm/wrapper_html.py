"""Main text of web pages by wrapper induction.

The pages of a host are one template filled in many times. Each page's tree of block elements is folded (neighbours of one
label are one node, and what repeats inside them is laid over itself); the most frequent folded tree of a host is its
reference, and simple tree matching aligns every other tree with it. An aligned node is a slot; a node without a partner in
the reference has its path of labels as its slot. A host's different pages vote on each slot: is it closed (navigation, header,
footer, aside, form, hidden parts, class names of adverts, notices or reader comments), mostly links, part of an <article> or
<main>? And on each text: does it stand there on most pages? The wrapper is the outcome. Closed slots, slots of links outside
articles and constant texts outside articles are template; what varies in the other slots is content. Copies of a page have one
vote. A page is read by its host's wrapper; only slots that one page of the host has (or less than RARE of them) are judged by
the page's own votes.

Cases: null and empty pages give the empty text; a null or odd address belongs to the host ''; markup that ends early is read
as far as it goes; depth beyond DEPTH counts to the ancestor there, and beyond FLAT children nodes of one label are one (both
bound the cost of matching and drop no text); ties between trees go to the smaller one; an even vote leaves a slot open;
repeated rows give equal rows; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticetext.llm.common import Stage

DEPTH, FLAT = 50, 64
#: Template: on at least this share of a host's different pages, and on so many of them.
SHARE, LEAST = 0.6, 4
#: Pages of a host that a slot needs to be judged by all of them.
TWO = 2
#: Slots on less than this share of a host's different pages aren't part of its wrapper, which so stays bounded.
RARE = 0.01
#: Bytes of what hosts' templates may hold to be broadcast; beyond, they are joined by host and SALTS.
BROADCAST_BYTES, SALTS = 16 << 20, 16

# Elements of HTML and marks that sites use.
BLOCK = set("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
VOID = set("area base basefont bgsound br col embed frame hr img input keygen link meta param source track wbr".split())
RAW = set("script style noscript template iframe noframes noembed textarea title xmp svg select audio video".split())
CLOSED_TAGS = set("head nav footer aside form button dialog menu label output datalist".split())
CLOSED_ROLES = set("navigation banner contentinfo complementary search form dialog alertdialog alert menu menubar toolbar".split())
CLOSED_MARKS = set("ad ads adv advert adverts advertisement advertising adbox adslot adsense adsbygoogle sponsor sponsored sponsors promo promos promotion banner cookie cookies consent gdpr notice notices notification popup modal overlay newsletter subscribe subscription signup login sidebar aside rail widget widgets nav navbar navigation menu menus breadcrumb breadcrumbs pagination pager footer masthead topbar toolbar comment comments commentlist reply replies respond disqus discussion share sharing social related recommended recommendations trending popular copyright search skip hidden".split())
#: Words that leave a class name's meaning to its other words.
PLAIN_MARKS = set("a an and area article articles bar block body bottom box btn button buttons center col column container content fixed footer form global grid group header home icon icons id inner is item items js label left link links list ly main message module page panel post posts primary reader right row section secondary site slot small source space stories sub text the this to tools top unit us user wide wrap wrapper xl lg md sm xs".split())
P_CLOSERS = BLOCK - set("body html caption legend tbody td tfoot th thead tr dd dt li summary figcaption".split())
IMPLIED = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "tbody": {"thead", "tbody", "tr", "td", "th"}, "tfoot": {"tbody", "tr", "td", "th"}}
FENCES = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table", "tr"}, "th": {"table", "tr"}, "tbody": {"table"}, "tfoot": {"table"}, "p": {"table", "td", "th", "button"}}

_MARKUP = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|</([a-zA-Z][^\s/>]*)[^>]*(?:>|\Z)|<([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*+)(?:>|\Z)|<([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)""", re.S)
_ATTRIBUTE = re.compile(r"""([^\s=/"'>]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
_MARK = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")


def _closes(marks: str) -> bool:
    """Is one of the class names or ids a mark of what is no content? share-buttons is, share-price isn't."""
    for name in marks.split():
        words = [w.lower() for w in _MARK.findall(name)]
        if any(w in CLOSED_MARKS for w in words) and all(w in CLOSED_MARKS or w in PLAIN_MARKS for w in words):
            return True
    return False


class Fold:
    """A node of a folded tree; place counts nodes in order of their making."""

    __slots__ = ("label", "parts", "at", "place", "path")

    def __init__(self, label: str, place: int, above: int = 0):
        self.label, self.parts, self.at, self.place = label, [], 0, place
        self.path = xxhash.xxh64_intdigest(label.encode("utf-8", "surrogatepass"), above)


class Page:
    """blocks: (text, place of the node, its path, closed, in an article or main, mostly links)."""

    def __init__(self, html: str):
        self.size = 1
        self.root = Fold("", 0)
        self.blocks: list[tuple[str, int, int, bool, bool, bool]] = []
        self._read(html)

    def _child(self, node: Fold, label: str) -> Fold:
        for k in range(max(node.at - 1, 0) if len(node.parts) < FLAT else 0, len(node.parts)):
            if node.parts[k].label == label:
                found = node.parts[k]
                node.at, found.at = k + 1, 0
                return found
        found = Fold(label, self.size, node.path)
        self.size += 1
        node.parts.insert(node.at, found)
        node.at += 1
        return found

    def _read(self, html: str) -> None:
        # of each open element: tag, folded node, closed to content, header inside a region, inside a region, inside a link
        stack: list[tuple[str, Fold, bool, bool, bool, bool]] = [("", self.root, False, False, False, False)]
        text: list[str] = []
        linked = 0
        raw, end = "", len(html)

        def flush() -> None:
            nonlocal linked
            said = " ".join(unescape("".join(text)).split())
            if said:
                _, node, closed, header, region, _ = stack[-1]
                closed = closed or (header and not any(t[0] in ("h1", "h2", "h3", "h4", "h5", "h6") for t in stack))
                self.blocks.append((said, node.place, node.path, closed, region, linked * 2 > len(said)))
            text.clear()
            linked = 0

        def close(tags: set[str] | frozenset[str], fence: set[str], all_: bool = False) -> None:
            """Ends the nearest open element of these tags (all_: the farthest), unless a fence stands before it."""
            hit = -1
            for k in range(len(stack) - 1, 0, -1):
                if stack[k][0] in tags:
                    hit = k
                    if not all_:
                        break
                elif stack[k][0] in fence:
                    break
            if hit > 0:
                if any(t[0] in BLOCK for t in stack[hit:]):
                    flush()
                del stack[hit:]

        at = 0
        for m in _MARKUP.finditer(html):
            if m.start() < at:
                continue
            if m.start() > at:
                piece = html[at : m.start()]
                text.append(piece)
                if stack[-1][5]:
                    linked += len(piece.strip())
            at = m.end()
            if m[1]:
                tag = m[1].lower()
                if tag == "br":
                    text.append(" ")
                elif tag not in VOID:
                    close({tag}, {"article", "main", "body"} - {tag} if tag not in ("html", "body", "main", "article", "div", "section") else set())
                continue
            name = m[2] or m[4]
            if not name:
                continue
            tag, given = name.lower(), (m[3] if m[2] else m[5]) or ""
            if tag in RAW:
                if not given.rstrip().endswith("/") or tag in ("script", "style", "title", "textarea", "iframe"):
                    stop = re.compile(rf"</{tag}(?=[\s/>]|\Z)[^>]*(?:>|\Z)", re.I).search(html, at)
                    at = stop.end() if stop else end
                text.append(" ")
                continue
            if tag in VOID:
                if tag == "hr":
                    flush()
                else:
                    text.append(" " if tag == "br" else "")
                continue
            if tag in P_CLOSERS:
                close({"p"}, FENCES["p"])
            if tag in IMPLIED:
                close(IMPLIED[tag], FENCES[tag], all_=True)
            block = tag in BLOCK
            if block:
                flush()
            _, node, closed, header, region, link = stack[-1]
            marks = ""
            if given.strip():
                named = {k.lower(): a or b or c for k, a, b, c in _ATTRIBUTE.findall(given)}
                marks = f"{named.get('class', '')} {named.get('id', '')}"
                role = named.get("role", "").lower()
                if tag not in ("html", "body", "main") and not closed:
                    closed = role in CLOSED_ROLES or "hidden" in named or named.get("aria-hidden") == "true" or "display:none" in named.get("style", "").replace(" ", "").lower() or _closes(marks)
                opens = tag in ("article", "main") or role == "main"
            else:
                opens = tag in ("article", "main")
            closed = closed or tag in CLOSED_TAGS
            if tag == "header" or any(w in ("header", "page-header", "site-header") for w in marks.lower().split()):
                header, closed = (True, closed) if region else (header, True)
            region = region or (opens and not closed)
            if block and len(stack) <= DEPTH:
                node = self._child(node, tag + "." + ".".join(sorted(re.sub(r"\d+", "#", marks).split())) if marks.strip() else tag)
            stack.append((tag, node, closed, header, region, link or tag == "a"))
            if given.endswith("/") and not block:
                stack.pop()
        if at < end:
            text.append(html[at:])
        flush()

    def tree(self) -> str:
        """The folded tree as text: a label and its place for each node, in brackets."""
        out: list[str] = []
        todo: list[Fold | str] = [self.root]
        while todo:
            n = todo.pop()
            if isinstance(n, str):
                out.append(n)
                continue
            out.append(f"({re.sub(r'[()|]', '_', n.label)}|{n.place}")
            todo.append(")")
            todo.extend(reversed(n.parts))
        return "".join(out)


def _tree(text: str) -> tuple:
    """(label, place, parts) from Page.tree()."""
    stack: list[list] = [[]]
    for m in re.finditer(r"\(([^()|]*)\|(\d+)|\)", text):
        if m[0] == ")":
            label, place, parts = stack.pop()
            stack[-1].append((label, place, tuple(parts))) if len(stack) == 1 else stack[-1][2].append((label, place, tuple(parts)))
        else:
            stack.append([m[1], int(m[2]), []])
    return stack[0][0]


def match(a: tuple, b: tuple) -> tuple[int, list[tuple[int, int]]]:
    """Simple tree matching: how many nodes of two trees pair up in order under paired parents, and the places of the pairs."""
    if a[0] != b[0]:
        return 0, []
    x, y = a[2], b[2]
    each = {(i, j): match(p, q) for i, p in enumerate(x) for j, q in enumerate(y) if p[0] == q[0]}
    best = np.zeros((len(x) + 1, len(y) + 1), int)
    for i in range(1, len(x) + 1):
        for j in range(1, len(y) + 1):
            pair = each.get((i - 1, j - 1))
            best[i, j] = max(best[i - 1, j], best[i, j - 1], best[i - 1, j - 1] + (pair[0] if pair else 0))
    i, j, pairs = len(x), len(y), [(a[1], b[1])]
    while i and j:
        if best[i, j] == best[i - 1, j]:
            i -= 1
        elif best[i, j] == best[i, j - 1]:
            j -= 1
        else:
            i, j = i - 1, j - 1
            pairs += each[i, j][1]
    return int(best[-1, -1]) + 1, pairs


class Aligner:
    """Places of the reference for the places of a tree; pairs of trees are remembered."""

    def __init__(self) -> None:
        self.known: dict[tuple[str, str], dict[int, int]] = {}

    def __call__(self, tree: str, reference: str) -> dict[int, int]:
        if len(self.known) > 5000:
            self.known.clear()
        if (tree, reference) not in self.known:
            self.known[tree, reference] = dict(match(_tree(tree), _tree(reference))[1])
        return self.known[tree, reference]


def _hash(text: str) -> int:
    return xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass")) - (1 << 63)


def _slot(place: int, path: int, to: dict[int, int]) -> int:
    """The aligned place, or a negative number from the path."""
    return to[place] if place in to else -1 - (path >> 2)


def _own_votes(slots: list[int], sizes: list[int], hints: list[int]) -> dict[int, int]:
    """Of each slot of one page, the hints that hold for more than half of its text."""
    sums: dict[int, list[int]] = {}
    for slot, size, hint in zip(slots, sizes, hints):
        of = sums.setdefault(slot, [0, 0, 0, 0])
        of[3] += size
        for k in range(3):
            of[k] += size * (hint >> k & 1)
    return {slot: sum(1 << k for k in range(3) if 2 * of[k] > of[3]) for slot, of in sums.items()}


def _hint(block: tuple) -> int:
    return block[3] | block[4] << 1 | block[5] << 2


def _profiles(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    names = ["host", "tree", "page", "nodes", "paths", "hashes", "sizes", "hints"]
    for f in frames:
        for at in range(0, len(f), 500):
            part, out = f.iloc[at : at + 500], []
            for host, html in zip(part["host"], part["html"]):
                page = Page(html or "")
                hashes = [_hash(b[0]) for b in page.blocks]
                out.append((host, page.tree(), _hash(" ".join(map(str, hashes))), [b[1] for b in page.blocks], [b[2] >> 1 for b in page.blocks], hashes, [len(b[0]) for b in page.blocks], [_hint(b) for b in page.blocks]))
            yield pd.DataFrame(out, columns=names)


def _votes(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """A page's votes on its slots (hash 0), and on each text that isn't closed, under its path: a constant may stand in several slots of a path."""
    align = Aligner()
    for f in frames:
        out: list[tuple] = []
        for host, tree, nodes, paths, hashes, sizes, hints, reference in f[["host", "tree", "nodes", "paths", "hashes", "sizes", "hints", "reference"]].itertuples(index=False):
            to = align(tree, reference)
            slots = [_slot(int(n), int(p) << 1, to) for n, p in zip(nodes, paths)]
            own = _own_votes(slots, [int(x) for x in sizes], [int(x) for x in hints])
            out += [(host, slot, 0, v & 1, v >> 1 & 1, v >> 2 & 1) for slot, v in own.items()]
            out += [(host, path, h, 0, 0, 0) for path, h in {(int(p), int(h)) for slot, p, h in zip(slots, paths, hashes) if not own[slot] & 1}]
        yield pd.DataFrame(out, columns=["host", "slot", "hash", "closed", "article", "linked"])


# What a wrapper says of a slot, and of a text that is template in a slot.
CLOSED, OPEN, ARTICLE, CONSTANT = range(4)


def main_text(page: Page, wrapper: dict[int, int] | None = None, constant: set[tuple[int, int]] = frozenset(), to: dict[int, int] | None = None) -> tuple[str, bool]:
    """The blocks that fill content slots, joined by two line ends; and did the wrapper judge every slot?"""
    wrapper, to = wrapper or {}, to or {}
    slots = [_slot(b[1], b[2] >> 1 << 1, to) for b in page.blocks]
    own = _own_votes(slots, [len(b[0]) for b in page.blocks], [_hint(b) for b in page.blocks])
    said = {s: wrapper[s] if s in wrapper else CLOSED if v & 1 else ARTICLE if v & 2 else CLOSED if v & 4 else OPEN for s, v in own.items()}
    kept = [b[0] for b, s in zip(page.blocks, slots) if said[s] == ARTICLE or said[s] == OPEN and (b[2] >> 1, _hash(b[0])) not in constant]
    return "\n\n".join(kept), all(s in wrapper for s in own)


def _extract(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    align, known = Aligner(), {}
    for f in frames:
        for at in range(0, len(f), 500):
            part, out = f.iloc[at : at + 500], []
            for host, html, reference, slots, hashes, codes in zip(part["host"], part["html"], part["reference"], part["slots"], part["hashes"], part["codes"]):
                page = Page(html or "")
                if reference is None or slots is None:
                    out.append(main_text(page))
                    continue
                if host not in known:
                    if len(known) > 2000:
                        known.clear()
                    rows = list(zip(map(int, slots), map(int, hashes), map(int, codes)))
                    known[host] = {s: c for s, _, c in rows if c != CONSTANT}, {(s, h) for s, h, c in rows if c == CONSTANT}
                out.append(main_text(page, *known[host], align(page.tree(), reference)))
            yield pd.DataFrame({"page_id": part["page_id"], "url": part["url"], "text": [t for t, _ in out], "n_chars": [len(t) for t, _ in out], "by_wrapper": [w for _, w in out]})


def host_of(url: str = "url"):
    return F.lower(F.coalesce(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]+)", 1), F.lit("")))


def induce(pages: DataFrame) -> DataFrame:
    """The wrapper of each host: (host, reference, slots, hashes, codes), the last three of one length."""
    stage = Stage(pages.sparkSession, "wrappers")
    kind = "host string, tree string, page long, nodes array<int>, paths array<long>, hashes array<long>, sizes array<int>, hints array<int>"
    different = stage.keep(pages.select(host_of().alias("host"), "html").mapInPandas(_profiles, kind).dropDuplicates(["host", "page"]))
    trees = different.groupBy("host", "tree").agg(F.count("*").alias("n"))
    best = F.min(F.struct((-F.col("n")).alias("n"), "tree"))
    hosts = stage.keep(trees.groupBy("host").agg(best.alias("best"), F.sum("n").alias("pages")).select("host", F.col("best.tree").alias("reference"), "pages"))
    aligned = _with_hosts(different.filter(F.size("nodes") > 0), hosts, ["reference"])
    sums = [F.sum(c).alias(c) for c in ("closed", "article", "linked")]
    votes = aligned.mapInPandas(_votes, "host string, slot long, hash long, closed int, article int, linked int").groupBy("host", "slot", "hash").agg(F.count("*").alias("n"), *sums)
    n, most = F.col("n"), lambda c: F.col(c) * 2 > F.col("n")
    is_slot = F.col("hash") == 0
    met = votes.filter(n >= F.when(is_slot, TWO).otherwise(LEAST)).join(hosts.select("host", "pages"), "host").filter(n >= F.col("pages") * F.when(is_slot, RARE).otherwise(SHARE))
    code = F.when(~is_slot, CONSTANT).when(most("closed"), CLOSED).when(most("article"), ARTICLE).when(most("linked"), CLOSED).otherwise(OPEN)
    listed = met.groupBy("host").agg(F.collect_list(F.struct("slot", "hash", code.alias("code"))).alias("v"))
    listed = listed.select("host", *[F.col(f"v.{c}").alias(d) for c, d in (("slot", "slots"), ("hash", "hashes"), ("code", "codes"))])
    return stage.keep(hosts.join(listed, "host", "left").select("host", "reference", "slots", "hashes", "codes"))


def _with_hosts(rows: DataFrame, hosts: DataFrame, names: list[str]) -> DataFrame:
    """rows with columns of hosts: broadcast while their bytes are bounded, else by host and salt."""
    side = hosts.select("host", *names)
    each = F.length("host") + 200 + sum(F.length(n) if n == "reference" else F.coalesce(F.size(n), F.lit(0)) * 12 for n in names)
    if (hosts.agg(F.sum(each)).first()[0] or 0) <= BROADCAST_BYTES:
        return rows.join(F.broadcast(side), "host", "left")
    side = side.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    salt = F.pmod(F.monotonically_increasing_id(), F.lit(SALTS)).cast("int")
    return rows.withColumn("salt", salt).join(side, ["host", "salt"], "left").drop("salt")


def extract_text(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars, by_wrapper) of every page; by_wrapper: its host's wrapper judged every slot of it."""
    rows = pages.select("page_id", "url", "html", host_of().alias("host"))
    joined = _with_hosts(rows, induce(pages), ["reference", "slots", "hashes", "codes"])
    return joined.select("page_id", "url", "host", "html", "reference", "slots", "hashes", "codes").mapInPandas(_extract, "page_id long, url string, text string, n_chars long, by_wrapper boolean")
