"""HTML main-text extraction with a site style tree.

Pages of a host are merged into one tree whose places are element paths (tag,
class, id, role and number among like siblings on the way down). For every place the tree counts, over the
host's pages, the presentation styles (the child tags in order) and the contents
(a hash of the text). A place has the normalised entropy of its styles as
presentation importance, and a text block the entropy of its contents: a menu
that every page repeats scores near 0, an article near 1. An element's composite
importance is (1 - g^n) own + g^n mean(children), n children. On each page
branches below the threshold go.

Two things are known before any statistics: elements whose role is never main
text (scripts, navigation, forms, adverts, comments and the like, by tag, role,
class or id) are dropped, and article and main elements are probably main text.
The latter is a prior, the tree decides: inside them a place counts as seen on
one more page with a value of its own, and each text block is judged for itself,
so what seven different pages or more all say in one place goes. Outside them a
place seen on one page only is dropped, unless such elements hold less than half
of the page's text; then, and without any, it stays. Pages of a host with equal
text are counted once, so copies of an article do not make it a menu.

The tree is never in one place: blocks of pages send distinct (host, place,
value) counts to owners and get importances back, so a host with a third of all
pages costs each block one entry a distinct value. Null html is empty, a page
without main text gives an empty string, a null url counts as one host. Repeated
rows, with one page_id or several, each get their own row and count as one page;
ties of the entropy need no order. Pages are read in one pass, whatever their
length, depth or unclosed tags and quotes. An empty table gives an empty result;
other columns, whatever their names, are ignored.
"""

from __future__ import annotations

import html as entities
import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from . import common as C

# HTML elements by kind.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title iframe svg math xmp noembed noframes".split())
NEVER = RAW | frozenset("head nav header footer aside form button select option input dialog menu object canvas audio video".split())
BLOCK = frozenset("address article aside blockquote body br caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
ENDS_P = BLOCK - {"br", "html", "body", "caption", "td", "th", "tr", "tbody", "thead", "tfoot"}
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "option": {"option"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}}
SCOPE = frozenset("ul ol dl table select div article section main body".split())
NOISE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar toolbar".split())
NOISE_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense banner sponsor sponsored promo promotion nav navbar navigation menu menubar breadcrumb breadcrumbs "
    "header masthead footer sidebar aside widget comment comments commentlist reply replies respond disqus notice notices cookie cookies consent gdpr popup modal overlay newsletter "
    "subscribe subscription signup login share sharing social related recommended toolbar pagination pager copyright disclaimer".split()
)
NAME = re.compile(r"/?[a-zA-Z][^\s/>]*")
IN_TAG = re.compile(r"[>\"']")
ATTRIBUTE = re.compile(r"([^\s\"'>/=]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
RAW_END = {tag: re.compile(rf"</{tag}\s*>", re.I) for tag in RAW}
WORDS = re.compile(r"[^a-z0-9]+")


class Node:
    __slots__ = ("tag", "mark", "never", "kept", "parts", "importance", "place", "holds", "blocky", "loose")

    def __init__(self, tag: str, attributes: str) -> None:
        self.tag, self.parts, self.importance, self.place, self.loose = tag, [], 1.0, 0, 0
        self.holds = self.blocky = False
        self.mark, self.never, self.kept = tag, tag in NEVER, tag in ("article", "main")
        if attributes:
            got: dict[str, str] = {}
            for m in ATTRIBUTE.finditer(attributes):
                got.setdefault(m[1].lower(), (m[2] or m[3] or m[4] or "").lower())
            if got:
                words = set(WORDS.split(got.get("class", "") + " " + got.get("id", "")))
                role = got.get("role", "")
                plain = tag in ("article", "main", "body", "html")
                self.never |= (not plain and bool(words & NOISE_WORDS)) or role in NOISE_ROLES or "hidden" in got or got.get("aria-hidden") == "true" or "display:none" in got.get("style", "").replace(" ", "")
                self.kept |= role in ("main", "article")
                self.mark = f"{tag}|{got.get('class', '')}|{got.get('id', '')}|{role}"


def tokens(page: str):
    """(text before, name, attributes) of each tag, a name with / for an end, and (text, "", "") for what no tag follows.

    One pass: a quote that is never closed ends its tag at the next >, and what no > follows is text.
    """
    at, n = 0, len(page)
    open_quote = {'"': True, "'": True}  # may there be another one ahead?
    begin = 0  # of the text not yet given
    while (lt := page.find("<", at)) >= 0:
        if page.startswith("<!--", lt):
            end = page.find("-->", lt + 4)
            yield page[begin:lt], "", ""
            begin = at = n if end < 0 else end + 3
            continue
        if page.startswith(("<!", "<?"), lt):
            end = page.find(">", lt)
            if end < 0:
                break
            yield page[begin:lt], "", ""
            begin = at = end + 1
            continue
        m = NAME.match(page, lt + 1)
        if m is None:
            at = lt + 1
            continue
        end = i = m.end()
        while (hit := IN_TAG.search(page, i)) and hit[0] != ">":
            close = page.find(hit[0], hit.end()) if open_quote[hit[0]] else -1
            if close < 0:
                open_quote[hit[0]] = False
                hit = IN_TAG.match(page, k) if (k := page.find(">", hit.end())) >= 0 else None
                break
            i = close + 1
        if hit is None:
            break
        yield page[begin:lt], m[0].lower(), page[end : hit.start()]
        begin = at = hit.end()
        raw = RAW_END.get(m[0].lower())
        if raw:
            got = raw.search(page, at)
            begin = at = got.end() if got else n
    yield page[begin:], "", ""


class Open:
    """The open elements, with the places of each tag among them, so that no end tag searches the whole stack."""

    def __init__(self, root: Node) -> None:
        self.stack, self.at, self.scope = [root], {}, [0]

    def push(self, node: Node) -> None:
        self.at.setdefault(node.tag, []).append(len(self.stack))
        if node.tag in SCOPE:
            self.scope.append(len(self.stack))
        self.stack.append(node)

    def last(self, *tags: str) -> int:
        return max((self.at[t][-1] for t in tags if self.at.get(t)), default=0)

    def close(self, place: int) -> None:
        """End the element at this place and all in it."""
        while len(self.stack) > place:
            node = self.stack.pop()
            self.at[node.tag].pop()
            if node.tag in SCOPE:
                self.scope.pop()


def parse(page: str) -> Node:
    """A tree of elements and text (str parts); unclosed elements end where their parent does."""
    root = Node("#page", "")
    now = Open(root)
    for text, tag, attributes in tokens(page):
        if text:
            now.stack[-1].parts.append(text)
        if not tag:
            continue
        if tag[0] == "/":
            tag = tag[1:]
            place = now.last(tag)
            if place and (tag in BLOCK or place >= now.scope[-1]):  # an inline end does not close blocks
                now.close(place)
            continue
        if tag in ENDS_P and now.last("p") > max(now.scope[-1], now.last("li")):
            now.close(now.last("p"))
        if tag in CLOSES and now.last(*CLOSES[tag]) > now.scope[-1]:
            now.close(now.last(*CLOSES[tag]))
        node = Node(tag, attributes)
        now.stack[-1].parts.append(node)
        if tag not in RAW and tag not in VOID and not attributes.rstrip().endswith("/"):
            now.push(node)
    return root


def inner(node: Node) -> list[Node]:
    """Child elements that may be main text."""
    return [x for x in node.parts if isinstance(x, Node) and not x.never]


def shape(root: Node) -> None:
    """Which elements are blocks or have some inside, and which hold an article or main element."""
    order = [root]
    for node in order:  # parents before children, at any depth without recursion
        order += inner(node)
    for node in reversed(order):
        kids = inner(node)
        node.holds = node.kept or any(k.holds for k in kids)
        node.blocky = (node.tag in BLOCK and node.tag != "br") or any(k.blocky for k in kids)


def place_all(root: Node, host: str) -> list[tuple[int, int]]:
    """Give each open element its place in the host's tree; (place, value) of styles and, for text, of contents.

    A place is a chain of hashes: the parent's, the element's mark, its number among like siblings.
    """
    shape(root)
    h = xxhash.xxh3_64_intdigest
    out, todo = [], [(root, h(host), 1)]
    while todo:
        node, path, nth = todo.pop()
        path = h(f"{path}/{node.mark}#{nth}")
        kids = inner(node)
        text = " ".join(" ".join(x for x in node.parts if isinstance(x, str)).split())
        blocks = [k for k in kids if k.blocky]
        if blocks:
            node.place = h(f"s {path}")
            out.append((node.place, h(" ".join(k.mark for k in kids))))
            between = " ".join([text, *(words(k) for k in kids if not k.blocky)])
            if between.strip():
                node.loose = h(f"t {path}")
                out.append((node.loose, h(between)))
        else:
            node.place = h(f"c {path}")
            out.append((node.place, h(" ".join([text, *(words(k) for k in kids)]))))
        seen: dict[str, int] = {}
        for k in blocks:
            seen[k.mark] = seen.get(k.mark, 0) + 1
            todo.append((k, path, seen[k.mark]))
    return out


def words(node: Node) -> str:
    """All text of a branch, in page order."""
    out, todo = [], [node]
    while todo:
        x = todo.pop()
        if isinstance(x, str):
            out.append(x)
        elif x is node or not x.never:
            todo += reversed(x.parts)
    return " ".join(out)


def kept_words(root: Node) -> str:
    """All text of the article and main elements."""
    out, todo = [], [root]
    while todo:
        x = todo.pop()
        if x.kept:
            out.append(words(x))
        else:
            todo += [k for k in reversed(x.parts) if isinstance(k, Node) and k.holds]
    return " ".join(out)


def judge(place: int, own: dict[int, tuple[float, float]], inside: bool, alone: float) -> float:
    plain, prior = own.get(place, (-1.0, 1.0))
    return prior if inside else plain if plain >= 0 else alone


def weigh(root: Node, own: dict[int, tuple[float, float]], g: float, alone: float = 1.0) -> None:
    """Composite importance, bottom up; `alone` for a place outside article and main that one page has."""
    order = [(root, root.kept)]
    for node, inside in order:
        order += [(k, inside or k.kept) for k in inner(node) if k.blocky]
    for node, inside in reversed(order):
        kids = [k for k in inner(node) if k.blocky]
        node.importance = judge(node.place, own, inside, alone)
        if kids:
            share = g ** len(kids)
            node.importance = (1 - share) * node.importance + share * sum(k.importance for k in kids) / len(kids)


def main_text(root: Node, own: dict[int, tuple[float, float]], threshold: float, g: float) -> str:
    """Blocks in page order; white space within one becomes one space."""
    blocks: list[str] = []
    now: list[str] = []
    held = len("".join(kept_words(root).split()))
    alone = 0.0 if held and 2 * held >= len("".join(words(root).split())) else 1.0
    weigh(root, own, g, alone)

    def end() -> None:
        text = " ".join(entities.unescape("".join(now)).split())
        now.clear()
        if text:
            blocks.append(text)

    # what is still to do, the next one last: a text that stays, None for the end of a block, or an element,
    # whether it lies inside an article or main element, and whether its own text stays
    todo: list = [(root, False, True)]
    while todo:
        x = todo.pop()
        if x is None:
            end()
        elif isinstance(x, str):
            now.append(x)
        else:
            node, inside, alive = x
            if node.tag in BLOCK:
                end()
                todo.append(None)
            said = alive and (not node.loose or judge(node.loose, own, inside, alone) >= threshold)
            below: list = []
            for k in node.parts:
                if isinstance(k, str):
                    if said:
                        below.append(k)
                elif not k.never:
                    if not k.blocky:
                        below.append((k, inside, said))
                    elif inside or k.kept:
                        # an article's branch of many blocks is judged block by block
                        leaf = not any(y.blocky for y in inner(k))
                        below.append((k, True, not leaf or k.importance >= threshold))
                    elif k.holds or (alive and k.importance >= threshold):
                        below.append((k, False, alive and k.importance >= threshold))
            todo += reversed(below)
    end()
    return " ".join(blocks)


def host_of(url: str | None) -> str:
    rest = (url or "").split("://", 1)[-1]
    return rest.split("/", 1)[0].split("?", 1)[0].split("#", 1)[0].lower()


def _counted(table: pa.Table) -> pa.Table:
    """Of the blocks that have a page, the first counts it."""
    got = [(block, bucket, C.unpack(body)[0]) for block, bucket, body in C.sent(table)]
    _, first = np.unique(np.concatenate([x[2] for x in got]), return_index=True)
    mine = np.zeros(sum(len(x[2]) for x in got), bool)
    mine[first] = True
    cut = np.cumsum([0, *(len(x[2]) for x in got)])
    return C.replies(got[0][1], [(x[0], C.pack(x[2][mine[i:j]])) for x, i, j in zip(got, cut, cut[1:]) if mine[i:j].any()])


def _entropies(table: pa.Table) -> pa.Table:
    """Normalised entropy of the values at each place over the pages that have it (-1 for one page), and with one more page."""
    got = [(block, bucket, *C.unpack(body)) for block, bucket, body in C.sent(table)]
    place, value, count = (np.concatenate([x[i] for x in got]) for i in (2, 3, 4))
    order = np.lexsort((value, place))
    p, v, c = place[order], value[order], count[order].astype(np.float64)
    new = np.r_[True, (p[1:] != p[:-1]) | (v[1:] != v[:-1])]
    start = np.flatnonzero(new)
    p, c = p[start], np.add.reduceat(c, start)
    start = np.flatnonzero(np.r_[True, p[1:] != p[:-1]])
    total = np.add.reduceat(c, start)
    spread = np.add.reduceat(c * np.log(np.maximum(c, 1)), start)
    norm = lambda n: np.maximum(0, np.log(n) - spread / n) / np.log(n)
    plain = np.where(total > 1, norm(np.maximum(total, 2)), -1).astype(np.float32)
    prior = np.where(total > 1, norm(np.maximum(total, 1) + 1), 1).astype(np.float32)
    at = p[start]
    bucket = got[0][1]
    return C.replies(bucket, [(block, C.pack(u, plain[k], prior[k])) for block, _, x, *_ in got for u in [np.unique(x)] for k in [np.searchsorted(at, u)]])


def extract(pages: DataFrame, threshold: float = 0.2, g: float = 0.9, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", block_bytes: int = 4 << 20) -> DataFrame:
    """One row per row of pages: page_id, url, text, n_chars."""
    blocks = C.block_count(pages, block_bytes)
    owners = blocks
    source = F.coalesce(F.col(html_col), F.lit(""))
    base = pages.select(F.pmod(F.xxhash64(F.col(id_col), F.col(url_col), source), F.lit(blocks)).cast("int").alias("block"), F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), source.alias("html"))
    base = C.spread_blocks(base, blocks)

    def roots(table: pa.Table):
        """(host, tree, hash of host and text) of each page."""
        for url, page in zip(table["url"].to_pylist(), table["html"].to_pylist()):
            host, root = host_of(url), parse(page)
            yield host, root, xxhash.xxh3_64_intdigest(f"{host} {' '.join(words(root).split())}")

    def distinct(table: pa.Table) -> pa.Table:
        keys = np.unique(np.array([page for *_, page in roots(table)], np.uint64))
        cut = np.searchsorted(C.range_owner(keys, owners), np.arange(owners + 1))
        return C.blobs(table["block"][0].as_py(), {o: C.pack(keys[i:j]) for o, (i, j) in enumerate(zip(cut, cut[1:])) if j > i})

    def first(table: pa.Table, back: pa.Table) -> pa.Table:
        if not table.num_rows:
            return C.blobs(0, {})
        mine = {x for _, _, body in C.sent(back) for x in C.unpack(body)[0].tolist()}
        seen: dict[tuple[int, int], int] = {}
        for host, root, page in roots(table):
            for key in place_all(root, host):
                seen[key] = seen.get(key, 0) + (page in mine)
            mine.discard(page)
        keys = sorted(seen)
        place, value, count = np.array([k[0] for k in keys], np.uint64), np.array([k[1] for k in keys], np.uint64), np.array([seen[k] for k in keys], np.uint32)
        cut = np.searchsorted(C.range_owner(place, owners), np.arange(owners + 1))
        return C.blobs(table["block"][0].as_py(), {o: C.pack(place[i:j], value[i:j], count[i:j]) for o, (i, j) in enumerate(zip(cut, cut[1:])) if j > i})

    def last(table: pa.Table, back: pa.Table) -> pa.Table:
        own: dict[int, tuple[float, float]] = {}
        for _, _, body in C.sent(back):
            place, plain, prior = (x.tolist() for x in C.unpack(body))
            own.update(zip(place, zip(plain, prior)))
        texts = []
        for url, page in zip(table["url"].to_pylist(), table["html"].to_pylist()):
            root = parse(page)
            place_all(root, host_of(url))
            texts.append(main_text(root, own, threshold, g))
        return pa.table({"page_id": table["page_id"], "url": table["url"], "text": pa.array(texts, pa.string()), "n_chars": pa.array([len(t) for t in texts], pa.int64())})

    counts = C.answer(base, C.ask(base, distinct, _counted), first, C.BLOB)
    return C.answer(base, counts.groupBy("bucket").applyInArrow(C.lean_group(_entropies), C.BLOB), last, "page_id long, url string, text string, n_chars long")
