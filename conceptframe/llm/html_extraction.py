"""Main text of web pages by wrapper induction.

Pages of one host are aligned with reference pages of that host by simple tree matching: two trees
match if their roots have the same signature (tag, class, id), and their children are matched in
order so that most nodes correspond. A slot is what is aligned: an element, or what repeats below one
parent (neighbours of equal shape, and all text elements of one signature), so that lists and
articles of any length align. A page that aligns poorly with its reference is tried again with a reference of its own layout,
first among pages that are alike near the root, then deeper, so that in the end every page aligns with
one.

What is template and what is content is induced from how a slot varies over the aligned pages, pages
with one and the same article counted once. From the root the path goes down into the child slot whose
plain text (outside links) varies most in length, to the outermost article or main element on it, or
else to the element whose own text elements vary most: that slot is the content, what lies beside it is
template. Within the content a slot that nearly all pages have is template too if its text is the
same in nearly all of them (among two to four pages, in all), if most of it is links and it is no heading
or paragraph, or if it is a generic element (div and the like) and short in every page. Class and id only tell
elements apart; they never decide by their words, but for the few names under which reader comments
are published. Elements of the kinds nav, footer, aside, form, script and the like hold no content.

Where a page has no other to compare with, its content is its article or main element, or its body.

Edge cases: null html has empty text and null url is one host of its own; markup that is cut off or
left open is read as far as it goes, in time linear in its length and at any depth; a page whose main
text would all be template keeps it; repeated rows give repeated results; an empty table gives no rows;
further columns of the input are not read.
"""

from __future__ import annotations

import functools
import html as entities
import math
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import arrow_map, broadcast_if_small, materialize

MIN_PAGES, CONSTANT_SHARE = 5, 0.8
#: A page aligns with a reference if this share of its nodes correspond.
ALIGNED_SHARE = 0.6
#: Within the content: a slot is link-dense from this share of its text on, and short up to this share of the content's.
LINK_SHARE, SHORT_SHARE = 0.6, 0.1
#: Siblings of more pairs than this are aligned row by row as arrays, which gives the same in less time and memory.
MOST_PAIRS = 4096
_TAG = re.compile(r"<(/?)([A-Za-z][^\s/>]*+)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>")
_PLAIN_TAG = re.compile(r"<(/?)([A-Za-z][^\s/>]*+)([^>]*+)>")
_ATTR = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.IGNORECASE)
_SPACE = re.compile(r"\s+")
_RAW_END = {t: re.compile(rf"</{t}\s*>", re.IGNORECASE) for t in ("script", "style", "textarea", "title", "noscript", "template")}
#: Element kinds.
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_INLINE = frozenset("a abbr b bdi bdo big cite code del dfn em font i img ins kbd label mark q s samp small span strike strong sub sup tt u var wbr time data".split())
_FURNITURE = frozenset("nav footer aside form script style noscript iframe svg template button select textarea title head dialog menu object canvas audio video".split())
_CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
_SELF_CLOSING = {"li": ("li", ("ul", "ol", "menu")), "dt": ("dt dd", ("dl",)), "dd": ("dt dd", ("dl",)), "tr": ("tr td th", ("table", "tbody", "thead")), "td": ("td th", ("tr",)), "th": ("td th", ("tr",)), "option": ("option", ("select",))}
_TEXT_ELEMENTS = frozenset("h1 h2 h3 h4 h5 h6 p pre blockquote ul ol dl table figure figcaption hr details".split())
_PROSE = frozenset("h1 h2 h3 h4 h5 h6 p pre blockquote".split())
_GENERIC = frozenset("div section header center".split())
_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu".split())
#: Fixed names under which publishing software places reader comments, as whole class or id.
_COMMENTS = frozenset("comments comment-list commentlist respond disqus_thread".split())


class Node:
    __slots__ = ("tag", "sign", "furniture", "children", "text")

    def __init__(self, tag: str, sign: str = "", furniture: bool = False, text: str = ""):
        self.tag, self.sign, self.furniture, self.children, self.text = tag, sign or tag, furniture, [], text


def _element(tag: str, attributes: str) -> Node:
    if "=" not in attributes:
        return Node(tag, tag, tag in _FURNITURE)
    found = {m[1].lower(): m[2] or m[3] or m[4] or "" for m in _ATTR.finditer(attributes)}
    names = f"{found.get('class', '')} {found.get('id', '')}".lower().split()
    furniture = tag in _FURNITURE or not _COMMENTS.isdisjoint(names) or found.get("role", "").lower() in _ROLES
    return Node(tag, f"{tag}.{found.get('class', '')}#{found.get('id', '')}" if names else tag, furniture)


def parse(page: str) -> Node:
    """A forgiving tree of the page; text nodes have tag '' and keep their references undecoded.

    Where a quotation mark in a tag is never closed, quotes are ignored from there on."""
    root = Node("#root")
    stack, opened, at, tag_at, end = [root], Counter(), 0, _TAG, len(page)
    text_from = 0

    def text(to: int) -> None:
        if to > text_from:
            stack[-1].children.append(Node("", text=page[text_from:to]))

    def cut(k: int) -> None:
        for x in stack[k:]:
            opened[x.tag] -= 1
        del stack[k:]

    while at < end:
        start = page.find("<", at)
        if start < 0:
            break
        if page.startswith(("<!", "<?"), start):
            mark = "-->" if page.startswith("<!--", start) else ">"
            stop = page.find(mark, start + 2)
            text(start)
            at = text_from = end if stop < 0 else stop + len(mark)
            continue
        if not page[start + 1 : start + 3].lstrip("/")[:1].isalpha():
            at = start + 1
            continue
        m = tag_at.match(page, start)
        if not m and tag_at is _TAG and page[start + 1 : start + 2].isascii():
            m = _PLAIN_TAG.match(page, start)
            if m or page.find(">", start) < 0:
                tag_at = _PLAIN_TAG
        if not m:
            if page.find(">", start) < 0:
                break
            at = start + 1
            continue
        text(start)
        at = text_from = m.end()
        tag = m[2].lower()
        if m[1]:
            if opened[tag]:
                k = len(stack) - 1
                while stack[k].tag != tag:
                    k -= 1
                cut(k)
            elif tag in ("br", "p"):
                stack[-1].children.append(Node(tag))
            continue
        if tag in _CLOSES_P and opened["p"]:
            k = len(stack) - 1
            while stack[k].tag in _INLINE:
                k -= 1
            if stack[k].tag == "p":
                cut(k)
        if tag in _SELF_CLOSING:
            closes, within = _SELF_CLOSING[tag]
            closes = closes.split()
            if any(opened[c] for c in closes):
                least = None
                for k in range(len(stack) - 1, 0, -1):
                    if stack[k].tag in within:
                        break
                    if stack[k].tag in closes:
                        least = k
                        if tag != "tr":
                            break
                if least is not None:
                    cut(least)
        node = _element(tag, m[3])
        stack[-1].children.append(node)
        if tag in _RAW_END:
            m = _RAW_END[tag].search(page, at)
            at = text_from = m.end() if m else end
        elif tag not in _VOID and not m[3].endswith("/"):
            stack.append(node)
            opened[tag] += 1
    text(end)
    return root


class Slot:
    """A node, or what repeats, of the tree that is aligned."""

    __slots__ = ("sign", "tag", "nodes", "children", "index", "size", "shape", "height")

    def __init__(self, sign: str, tag: str, nodes: list[Node]):
        self.sign, self.tag, self.nodes, self.children, self.index, self.size, self.shape, self.height = sign, tag, nodes, [], -1, 1, 0, 0


def _kids(node: Node) -> list[Node]:
    """Children without white space, head, script and other parts that hold no text."""
    return [c for c in node.children if (c.text.strip() if not c.tag else c.tag not in ("script", "style", "head", "br"))]


def _absorb(into: Slot, other: Slot) -> None:
    """Add the nodes of a slot of equal shape, its children's to the children."""
    todo = [(into, other)]
    while todo:
        a, b = todo.pop()
        a.nodes += b.nodes
        todo += zip(a.children, b.children)


def slots(root: Node) -> Slot:
    """The tree of slots below a node, built from the leaves up."""
    top = Slot(root.sign, root.tag, [root])
    order, todo = [], [(top, root, None)]
    while todo:
        slot, node, parent = todo.pop()
        order.append((slot, parent))
        kids = _kids(node)
        if node is root or any(c.tag and c.tag not in _INLINE for c in kids):
            todo += [(Slot(c.sign, c.tag, [c]), c, slot) for c in kids]
    for slot, parent in reversed(order):
        # whoever comes out last is a first child, so children were added in page order
        if slot.children:
            merged: list[Slot] = []
            texts: dict[str, Slot] = {}
            for c in slot.children:
                if c.tag in _TEXT_ELEMENTS and not c.children:
                    if c.sign in texts:
                        texts[c.sign].nodes += c.nodes
                        continue
                    texts[c.sign] = c
                elif merged and merged[-1].shape == c.shape:
                    _absorb(merged[-1], c)
                    continue
                merged.append(c)
            slot.children = merged
            slot.size += sum(c.size for c in merged)
            slot.height = 1 + max(c.height for c in merged)
        slot.shape = hash((slot.sign, tuple(c.shape for c in slot.children)))
        if parent is not None:
            parent.children.append(slot)
    return top


def numbered(top: Slot) -> list[Slot]:
    found, todo = [], [top]
    while todo:
        s = todo.pop()
        s.index = len(found)
        found.append(s)
        todo += reversed(s.children)
    return found


def _sibling_table(left: list[Slot], right: list[Slot], weight) -> list[list[int]]:
    table = [[0] * (len(right) + 1)]
    for a in left:
        above, row = table[-1], [0]
        for j, b in enumerate(right, 1):
            w = weight(a, b) if a.sign == b.sign else 0
            row.append(max(row[-1], above[j], above[j - 1] + w if w else 0))
        table.append(row)
    return table


def _array_rows(left: list[Slot], right: list[Slot], weight):
    """-> function from a row of the sibling table and its number to the next row."""
    kinds: dict[int, int] = {}
    place = np.array([kinds.setdefault(b.shape, len(kinds)) for b in right])
    first = {b.shape: b for b in reversed(right)}
    known: dict[int, np.ndarray] = {}

    def following(above: np.ndarray, i: int) -> np.ndarray:
        a = left[i]
        if a.shape not in known:
            known[a.shape] = np.array([weight(a, first[k]) if first[k].sign == a.sign else 0 for k in kinds], np.int32)
        row = above.copy()
        np.maximum(row[1:], above[:-1] + known[a.shape][place], out=row[1:])
        return np.maximum.accumulate(row, out=row)

    return following


def _heaviest(left: list[Slot], right: list[Slot], weight) -> int:
    """Weight of the heaviest order-keeping match of siblings."""
    if len(left) * len(right) <= MOST_PAIRS:
        return _sibling_table(left, right, weight)[-1][-1]
    following, row = _array_rows(left, right, weight), np.zeros(len(right) + 1, np.int32)
    for i in range(len(left)):
        row = following(row, i)
    return int(row[-1])


def _matched(left: list[Slot], right: list[Slot], weight) -> list[tuple[Slot, Slot]]:
    """The pairs of such a match, last ones first. Of a long table only some rows are kept; those between are made again."""
    i, j = len(left), len(right)
    if i * j <= MOST_PAIRS:
        step, kept, following = i + 1, [_sibling_table(left, right, weight)], None
    else:
        step, following, row, kept = math.isqrt(i) + 1, _array_rows(left, right, weight), np.zeros(j + 1, np.int32), []
        for k in range(i):
            if k % step == 0:
                kept.append(row)
            row = following(row, k)
    out = []
    while i and j:
        start = (i - 1) // step * step
        table = kept.pop() if following is None else [kept[start // step]]
        while len(table) <= i - start:
            table.append(following(table[-1], start + len(table) - 1))
        while i > start and j:
            c, d = left[i - 1], right[j - 1]
            row, above = table[i - start], table[i - start - 1]
            if c.sign == d.sign and row[j] == above[j - 1] + weight(c, d):
                out.append((c, d))
                i, j = i - 1, j - 1
            elif row[j] == above[j]:
                i -= 1
            else:
                j -= 1
    return out


def tree_match(a: Slot, b: Slot) -> tuple[int, list[tuple[Slot, Slot]]]:
    """Simple tree matching: the number of nodes in the largest order-keeping match of a and b whose roots
    correspond, and the corresponding slots; nothing if the signatures differ. A pair of shapes is
    weighed once, from the leaves up."""
    if a.sign != b.sign:
        return 0, []
    # pairs of different shapes with children on both sides: the slots, later their weight
    seen: dict[tuple[int, int], tuple[Slot, Slot] | int] = {}
    todo = [(a, b)]
    while todo:
        x, y = todo.pop()
        if x.shape == y.shape or not x.children or not y.children or (x.shape, y.shape) in seen:
            continue
        seen[x.shape, y.shape] = (x, y)
        by_sign: dict[str, dict[int, Slot]] = {}
        for d in y.children:
            by_sign.setdefault(d.sign, {})[d.shape] = d
        todo += [(c, d) for c in {c.shape: c for c in x.children}.values() for d in by_sign.get(c.sign, {}).values()]

    def weight(x: Slot, y: Slot) -> int:
        return x.size if x.shape == y.shape else seen[x.shape, y.shape] if x.children and y.children else 1

    for key in sorted(seen, key=lambda k: seen[k][0].height):
        x, y = seen[key]
        seen[key] = 1 + _heaviest(x.children, y.children, weight)
    pairs, todo = [], [(a, b)]
    while todo:
        x, y = todo.pop()
        pairs.append((x, y))
        todo += zip(x.children, y.children) if x.shape == y.shape else _matched(x.children, y.children, weight)
    return weight(a, b), pairs


def pieces(node: Node, skip=frozenset(), furniture: bool = True, header: bool = False) -> list[str]:
    """Text pieces of a node in page order; a blank piece separates blocks. Furniture, skipped nodes and, with
    `header`, header elements outside of articles are left out."""
    out: list[str] = []
    todo: list = [(node, header)]
    while todo:
        item = todo.pop()
        if isinstance(item, str):
            out.append(item)
            continue
        n, outside = item
        if not n.tag:
            out.append(n.text)
        elif (furniture and n.furniture) or id(n) in skip or n.tag in ("script", "style") or (outside and n.tag == "header"):
            out.append(" ")
        else:
            edge = "" if n.tag in _INLINE else " "
            out.append(edge)
            todo.append(edge)
            outside = outside and n.tag not in ("article", "main")
            todo += [(c, outside) for c in reversed(n.children)]
    return out


def clean(found: list[str]) -> str:
    return _SPACE.sub(" ", entities.unescape("".join(found))).strip()


def outermost(root: Node, tag: str) -> list[Node]:
    """The outermost elements of a kind, none within furniture."""
    found, todo = [], list(reversed(root.children))
    while todo:
        c = todo.pop()
        if c.tag == tag and not c.furniture:
            found.append(c)
        elif c.tag and not c.furniture:
            todo += reversed(c.children)
    return found


def plain_main(root: Node) -> str:
    """Main text without a wrapper: of the article elements, else the main elements, else the body or all."""
    for tag in ("article", "main", "body"):
        found = outermost(root, tag)
        text = " ".join(t for t in (clean(pieces(r, header=True)) for r in found) if t)
        if text or (found and tag == "body"):
            return text
    return clean(pieces(root, header=True))


def _hash(text: str) -> int:
    return xxhash.xxh3_64_intdigest(text.encode("utf-8", "surrogatepass")) - (1 << 63)


def _link_chars(nodes: list[Node]) -> int:
    total, todo = 0, [(n, n.tag == "a") for n in nodes]
    while todo:
        n, linked = todo.pop()
        if not n.tag:
            total += len(n.text.strip()) if linked else 0
        else:
            todo += [(c, linked or c.tag == "a") for c in n.children]
    return total


def _leaf_text(nodes: list[Node]) -> str:
    if all(not c.tag for n in nodes for c in n.children):
        return clean([f" {n.text if not n.tag else ''.join([c.text for c in n.children])} " for n in nodes if n.tag not in ("script", "style")])
    return clean([p for n in nodes for p in (*pieces(n, furniture=False), " ")])


def _facts(every: list[Slot]) -> tuple[list[int], list[int], list[int]]:
    """Characters, characters in links, and text hash of every slot; the hash of leaves only, else 0."""
    chars, links, hashes = [0] * len(every), [0] * len(every), [0] * len(every)
    for s in reversed(every):
        if s.children:
            chars[s.index] = sum(chars[c.index] for c in s.children)
            links[s.index] = sum(links[c.index] for c in s.children)
        else:
            text = _leaf_text(s.nodes)
            chars[s.index], hashes[s.index] = len(text), _hash(text)
            links[s.index] = min(len(text), _link_chars(s.nodes))
    return chars, links, hashes


@functools.lru_cache(maxsize=256)
def _reference(page: str) -> tuple[Slot, list[Slot], list[int]]:
    top = slots(parse(page))
    every = numbered(top)
    return top, every, _facts(every)[2]


def align(page: str, reference: str) -> tuple[int, list[tuple[int, int, int, bool]], bool]:
    """-> hash of the text that tells the page from others; (reference slot, characters, of them in links, same text as the
    reference) of the slots that correspond; whether the page aligns."""
    own = slots(parse(page))
    top, _, known = _reference(reference)
    chars, links, hashes = _facts(numbered(own))
    n, pairs = tree_match(top, own)
    shared = {b.index for a, b in pairs if not a.children and not b.children and known[a.index] == hashes[b.index]}
    # the longest text that isn't the reference's stands for the article
    article = max(((chars[i] - links[i], x) for i, x in enumerate(hashes) if x and i not in shared), default=(0, 0))[1]
    return article, [(a.index, chars[b.index], links[b.index], b.index in shared) for a, b in pairs], n >= ALIGNED_SHARE * own.size


def layout(page: str, depth: int) -> tuple[int, bool]:
    """-> hash of the page's nodes down to that depth, whether the page ends above it."""
    out, whole, todo = [], True, [(slots(parse(page)), 0)]
    while todo:
        s, d = todo.pop()
        out.append(f"{d} {s.sign}")
        if d < depth:
            todo += [(c, d + 1) for c in reversed(s.children)]
        elif s.children:
            whole = False
    return _hash("\n".join(out)), whole


def induce(reference: str, facts: dict[int, tuple], min_pages: int = MIN_PAGES, share: float = CONSTANT_SHARE) -> tuple[int, list[int]] | None:
    """facts: slot -> (pages, sum of plain characters, sum of their squares, most characters, characters,
    in links, pages with the reference's text). -> content slot, template slots (as ~slot those that are
    template only where their text is the reference's); None for a single page."""
    _, every, _ = _reference(reference)
    pages = facts[0][0] if 0 in facts else 0
    if pages < 2:
        return None
    need = share if pages >= min_pages else 1.0
    varied, spread = [0.0] * len(every), [0.0] * len(every)
    for s in reversed(every):
        n, plain, squares, _, _, _, same = facts.get(s.index, (0,) * 7)
        mean = plain / pages
        spread[s.index] = max(0.0, squares / pages - mean * mean) ** 0.5
        varied[s.index] = sum(varied[c.index] for c in s.children) if s.children else mean * (1 - same / n if n else 0)
    content = every[0]
    while content.children and content.tag not in ("article", "main") and not content.nodes[0].furniture:
        best = max(content.children, key=lambda c: (0 if c.nodes[0].furniture else spread[c.index] + varied[c.index]))
        if best.tag in ("article", "main"):
            content = best
        if not best.children or best.tag in _TEXT_ELEMENTS or spread[best.index] + varied[best.index] <= 0.5 * (spread[content.index] + varied[content.index]):
            break
        content = best
    path = {s.index for s in every if s.index < content.index < s.index + s.size}
    size = facts[content.index][4] / pages if content.index in facts else 0
    inside = range(content.index, content.index + content.size)
    template = []
    for s in every:
        if s.index not in inside:
            if s.index not in path:
                template.append(s.index)
            continue
        if s is content or s.index not in facts:
            continue
        n, _, _, most, chars, links, same = facts[s.index]
        if n < need * pages or not chars:
            continue
        constant = not s.children and same >= need * n
        linked = s.tag not in _PROSE and s.tag and links >= LINK_SHARE * chars
        short = not s.children and s.tag in _GENERIC and most <= SHORT_SHARE * size
        if linked or short:
            template.append(s.index)
        elif constant:
            template.append(~s.index)
    return content.index, template


def extract(page: str | None, reference: str | None = None, content: int | None = None, template=()) -> str:
    """The main text of a page, given its host's reference page, the content slot and the template slots."""
    if not page:
        return ""
    root = parse(page)
    if reference and content is not None:
        top, every, known = _reference(reference)
        places = {a.index: b for a, b in tree_match(top, slots(root))[1]}
        if content in places:
            skip, inside = set(), range(content, content + every[content].size)
            for t in template:
                at = t if t >= 0 else ~t
                if at in inside and at in places and (t >= 0 or known[at] == _hash(_leaf_text(places[at].nodes))):
                    skip.update(map(id, places[at].nodes))
            regions = outermost(root, every[content].tag) if every[content].tag in ("article", "main") else places[content].nodes
            text = " ".join(t for t in (clean(pieces(x, skip)) for x in regions) if t)
            if text:
                return text
    return plain_main(root)


def host_of(url: Column) -> Column:
    return F.lower(F.coalesce(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1), F.lit("")))


def _references(rows: DataFrame) -> DataFrame:
    """rows(host, layout, h, html) -> host, layout, ref, reference: of each layout the page of smallest hash h."""
    chosen = materialize(rows.groupBy("host", "layout").agg(F.min("h").alias("h")), "chosen")
    pages = rows.select("host", "layout", "h", "html").join(broadcast_if_small(chosen), ["host", "layout", "h"], "left_semi")
    return materialize(pages.dropDuplicates(["host", "layout"]).select("host", "layout", F.col("h").alias("ref"), F.col("html").alias("reference")), "reference")


def _with_layout(rows: DataFrame, depth: int) -> DataFrame:
    def run(batches):
        for batch in batches:
            found = [layout(p.as_py(), depth) for p in batch.column(2)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([x for x, _ in found], pa.int64()), pa.array([w for _, w in found], pa.bool_())], ["host", "h", "html", "layout", "whole"])

    return rows.select("host", "h", "html").transform(arrow_map, run, "host string, h long, html string, layout long, whole boolean")


_FACTS = pa.list_(pa.struct([("slot", pa.int32()), ("chars", pa.int64()), ("links", pa.int64()), ("same", pa.bool_())]))
_ALIGNED = pa.schema([("host", pa.string()), ("h", pa.int64()), ("ref", pa.int64()), ("article", pa.int64()), ("facts", _FACTS), ("fits", pa.bool_())])


def _aligned(rows: DataFrame) -> DataFrame:
    """rows(host, h, html, whole, ref, reference) -> how each page aligns with its reference; of one layout to the leaves it always does."""

    def run(batches):
        for batch in batches:
            out = []
            for host, h, page, whole, ref, reference in zip(*batch.columns):
                article, found, fits = align(page.as_py(), reference.as_py())
                facts = [dict(zip(("slot", "chars", "links", "same"), x)) for x in found]
                out.append({"host": host.as_py(), "h": h.as_py(), "ref": ref.as_py(), "article": article, "facts": facts, "fits": fits or whole.as_py()})
            yield pa.RecordBatch.from_pylist(out, _ALIGNED)

    return rows.select("host", "h", "html", "whole", "ref", "reference").transform(
        arrow_map, run, "host string, h long, ref long, article long, facts array<struct<slot:int,chars:bigint,links:bigint,same:boolean>>, fits boolean"
    )


def references_of(rows: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame | None]:
    """rows(host, h, html) -> references(host, ref, reference), alignments of the pages that fit theirs,
    and host, h, ref of pages that don't go with the first reference of their host (None if all do).
    Each round looks one level deeper, so rounds end at the depth of the deepest page."""
    todo = rows.where("html <> ''").withColumn("layout", F.lit(0).cast("long")).withColumn("whole", F.lit(False))
    references, fitting, depth = [], [], 1
    while True:
        reference = _references(todo)
        references.append(reference.select("host", "ref", "reference"))
        tried = materialize(_aligned(todo.join(broadcast_if_small(reference), ["host", "layout"])), "aligned")
        fitting.append(tried.where("fits"))
        poor = materialize(tried.where("not fits").select("host", "h").distinct(), "poor")
        if poor.isEmpty():
            break
        depth += 1
        todo = materialize(_with_layout(rows.where("html <> ''").join(broadcast_if_small(poor), ["host", "h"], "left_semi"), depth), "layout")
    later = functools.reduce(DataFrame.union, [f.select("host", "h", "ref") for f in fitting[1:]]).distinct() if fitting[1:] else None
    return functools.reduce(DataFrame.union, references).dropDuplicates(["host", "ref"]), functools.reduce(DataFrame.union, fitting), later


def wrappers(references: DataFrame, aligned: DataFrame, min_pages: int = MIN_PAGES, share: float = CONSTANT_SHARE) -> DataFrame:
    """-> host, ref, reference, content, template: what is content and what template in each reference page;
    content is null where no two pages with different articles align."""
    each = aligned.dropDuplicates(["host", "ref", "article"]).select("host", "ref", F.explode("facts").alias("f")).select("host", "ref", "f.*", (F.col("f.chars") - F.col("f.links")).alias("plain"))
    slot = each.groupBy("host", "ref", "slot").agg(
        F.count("*").alias("n"), F.sum("plain").alias("plain"), F.sum(F.col("plain").cast("double") * F.col("plain")).alias("squares"), F.max("chars").alias("most"),
        F.sum("chars").alias("chars"), F.sum("links").alias("links"), F.sum(F.col("same").cast("long")).alias("same"),
    )
    # one row a reference page, as many facts as it has slots
    facts = slot.groupBy("host", "ref").agg(F.collect_list(F.struct("slot", "n", "plain", "squares", "most", "chars", "links", "same")).alias("facts"))

    def run(batches):
        for batch in batches:
            contents, found = [], []
            for reference, rows in zip(batch.column(2), batch.column(3)):
                made = induce(reference.as_py(), {r["slot"]: tuple(r[k] for k in ("n", "plain", "squares", "most", "chars", "links", "same")) for r in rows.as_py()}, min_pages, share)
                contents.append(made[0] if made else None)
                found.append(made[1] if made else [])
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(contents, pa.int32()), pa.array(found, pa.list_(pa.int32()))], ["host", "ref", "reference", "content", "template"])

    return references.join(facts, ["host", "ref"]).select("host", "ref", "reference", "facts").transform(arrow_map, run, "host string, ref long, reference string, content int, template array<int>")


def main_text(pages: DataFrame, min_pages: int = MIN_PAGES, share: float = CONSTANT_SHARE) -> DataFrame:
    """pages(page_id, url, html) -> page_id, url, text, n_chars."""
    rows = pages.select(host_of(F.col("url")).alias("host"), "page_id", "url", F.col("html").cast("string").alias("html")).withColumn("h", F.xxhash64("html"))
    references, aligned, later = references_of(rows)
    known = materialize(wrappers(references, aligned, min_pages, share), "wrappers")
    if later is None:
        ready = rows.join(broadcast_if_small(known.drop("ref")), "host", "left")
    else:
        later = materialize(later, "later")
        first = materialize(aligned.select("host", "ref", "h").join(later.select("host", "h"), ["host", "h"], "left_anti").select("host", F.col("ref").alias("first")).distinct(), "first")
        placed = rows.join(broadcast_if_small(later), ["host", "h"], "left").join(broadcast_if_small(first), "host", "left").withColumn("ref", F.coalesce("ref", "first"))
        ready = placed.join(broadcast_if_small(known), ["host", "ref"], "left")

    def run(batches):
        for batch in batches:
            texts = [extract(p.as_py(), r.as_py(), c.as_py(), t.as_py() or ()) for p, r, c, t in zip(*batch.columns[2:6])]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string())], ["page_id", "url", "text"])

    out = ready.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), "html", "reference", "content", "template").transform(arrow_map, run, "page_id long, url string, text string")
    return out.select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))
