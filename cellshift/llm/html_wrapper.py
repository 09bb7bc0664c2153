"""HTML extraction by inferred wrappers (union-free regular expressions over page tokens).

1. A page's token stream (tags with their classes, text) becomes a tree of groups. The shape of a page (the keys of its upper groups and content
   groups) tells page types of a host apart.
2. Pages of one host and shape are aligned, all of them. Where streams differ, equal neighbours fold into a repeated group ``(...)+``, groups that
   a page lacks become optional ``(...)?``, and text that differs becomes a slot; what stays is the wrapper of the type. Pages of one skeleton (the
   stream without its texts) differ in slots alone and are aligned where they are read, in any order; the skeletons of a type are then aligned
   in the order of their hashes, in parts and then the parts, so that a large type is no single task's work.
3. The wrapper names the content group (by element, role or class, else the group with the most slot text). Where no element or class names it, constant
   texts outside prose may be template: those that at least TEMPLATE_SHARE of the pages of the type repeat, two at least, are left out. A slot keeps
   a majority vote of its texts, which no text of that share can lose; the share itself is counted over all pages.
4. Every page is read through its type's wrapper: the text of all outermost content groups in page order, block by block, without boilerplate. A page
   without such a wrapper or group is read through the wrapper of its own stream.

Wrappers are small; while all of them take less than BROADCAST_BYTES they are broadcast, beyond they are joined by host and shape.

Defined cases: null or empty html gives an empty text; a null or odd url belongs to the host ''; unclosed and misnested tags are closed by their
ancestors, at any depth; repeated page ids and equal pages give equal texts; extra columns are
ignored; an empty table gives no rows. The tokenizer is linear: a 1 MB run of unclosed tags takes a fraction of a second.
"""

from __future__ import annotations

import html as html_lib
import json
import re
from collections.abc import Iterator
from difflib import SequenceMatcher

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, short_batches

PARTS = 64  #: parts of a type's skeletons that are aligned side by side
BROADCAST_BYTES = 32 << 20
ALIGN_DEPTH = 100  #: deeper groups count as part of their ancestor where wrappers are aligned (not where pages are read)
SHAPE_DEPTH = 3
TEMPLATE_SHARE = 0.9
SLOT = "\0"

# Element names and the words of class, id and role that mark a group.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = "script|style|noscript|template|textarea|title|iframe|svg|math|object|canvas|xmp"
BLOCK = frozenset("address article aside blockquote body caption center dd details div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
CLOSES_P = BLOCK - {"body", "html", "head", "caption", "tbody", "thead", "tfoot", "tr", "td", "th", "dd", "dt", "legend", "li", "summary"}
SELF_CLOSING = {"li": "li", "dt": "dt dd", "dd": "dt dd", "tr": "tr td th", "td": "td th", "th": "td th", "option": "option"}
SCOPE = {"li": "ul ol menu", "dt": "dl", "dd": "dl", "tr": "table", "td": "tr table", "th": "tr table", "option": "select"}
BOILER_TAGS = frozenset("nav header footer aside form menu button select head dialog".split())
BOILER_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner nav navbar navigation menu menubar breadcrumb breadcrumbs header masthead footer sidebar rail "
    "cookie cookies consent gdpr notice notices alert popup modal overlay newsletter subscribe signup login comment comments commentlist disqus respond replies share sharing social related recommended "
    "widget toolbar pagination pager skip hidden complementary contentinfo search toc".split()
)
#: Classes such as entry-header name a part of the content.
CONTENT_PARTS = re.compile(r"(?:article|entry|post|content|story|main)[-_]+(?:header|banner|search|toc)")
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
HEADING_WORDS = frozenset("header masthead banner toc search".split())
CONTENT_WORDS = frozenset("article content post entry story main body maincontent".split())
PROSE = frozenset("p h1 h2 h3 h4 h5 h6 li blockquote pre td th dd dt figcaption".split())

_TOKEN = re.compile(
    rf"<!--.*?(?:-->|$)|<({RAW})\b(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+>.*?(?:</\1\s*+>|$)|<[!?][^>]*+(?:>|$)|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>|<(/?)([a-zA-Z][^\s/>]*+)([^>]*+)>",
    re.S | re.I,
)
_ATTRIBUTE = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))|\b(hidden)\b|\b(?:style)\s*=\s*[\"'][^\"']*display\s*:\s*(none)", re.I)


def _marks(tag: str, name: str) -> bool:
    """Whether a class, id or role marks boilerplate: a whole word of it does, unless it names a part of the content or a heading's looks."""
    if CONTENT_PARTS.fullmatch(name):
        return False
    found = {w for w in re.split(r"[-_]", name) if w in BOILER_WORDS}
    return bool(found - HEADING_WORDS if tag in HEADINGS else found)


class Group:
    """An element, or the root: its key (name and classes), marks, children (groups, or strings of raw text) and how many groups of pages it
    stands for."""

    __slots__ = ("tag", "words", "kids", "optional", "repeated", "boiler", "n")

    def __init__(self, tag: str, words: tuple[str, ...] = ()):
        self.tag, self.words, self.kids = tag, words, []
        self.optional = self.repeated = False
        self.n = 1
        self.boiler = tag in BOILER_TAGS or bool(words) and tag not in ("html", "body") and any(_marks(tag, x) for x in words)

    @property
    def key(self) -> str:
        return ".".join((self.tag, *self.words))


def parse(html: str) -> Group:
    """Tree of a token stream; raw-text elements, comments and declarations vanish."""
    root = Group("#root")
    stack = [root]
    open_: dict[str, int] = {}  # how often each element is open, so that no search for one goes in vain
    end = html.rfind(">") + 1  # no tag ends beyond

    def close(k: int) -> None:
        for g in stack[k:]:
            open_[g.tag] -= 1
        del stack[k:]

    at = 0
    broken = False
    for m in _TOKEN.finditer(html, 0, end):
        if m.start() > at:
            stack[-1].kids.append(html[at : m.start()])
        at = m.end()
        name = m[3] or m[6]
        if not name:
            whole = m[0].lower()
            broken = at == end and not (whole.endswith("-->") if whole.startswith("<!--") else whole.rstrip("> \t\r\n\f").endswith(f"</{m[1].lower()}") if m[1] else whole.endswith(">"))
            continue
        name = name.lower()
        if m[2] or m[5]:
            if open_.get(name):
                k = len(stack) - 1
                while stack[k].tag != name:
                    k -= 1
                close(k)
            continue
        raw = m[4] or m[7] or ""
        words: tuple[str, ...] = ()
        if raw:
            words = tuple(sorted({w.lower() for a in _ATTRIBUTE.finditer(raw) for w in (a[2] or a[3] or a[4] or a[5] or ("hidden" if a[6] else "")).split()}))
        if name in CLOSES_P or name in SELF_CLOSING:
            same, stop = ({"p"}, set()) if name in CLOSES_P else (set(SELF_CLOSING[name].split()), set(SCOPE[name].split()))
            if any(open_.get(x) for x in same):
                for k in range(len(stack) - 1, 0, -1):
                    if stack[k].tag in same:
                        close(k)
                        break
                    if stack[k].tag in stop or stack[k].tag in BLOCK:
                        break
        group = Group(name, words)
        stack[-1].kids.append(group)
        if name not in VOID and not raw.endswith("/"):
            stack.append(group)
            open_[name] = open_.get(name, 0) + 1
    if not broken and at < len(html):
        # text behind the last tag, up to a comment or declaration that never ends
        rest = html[at:end] + re.split(r"<[!?]", html[end:], maxsplit=1)[0]
        if rest:
            stack[-1].kids.append(rest)
    return root


def _squash(text: str) -> str:
    return " ".join(html_lib.unescape(text).split())


def is_slot(k) -> bool:
    return isinstance(k, str) and k.startswith(SLOT)


def _vote(k: str, n: int) -> tuple[str, int]:
    """Leading text of a string among ``n`` groups and its votes; a slot is the mark, or the mark, votes, mark and text."""
    if not is_slot(k):
        return k, n
    _, votes, text = k.split(SLOT, 2) if len(k) > 1 else ("", "0", "")
    return text, int(votes)


def _meet(x: str, nx: int, y: str, ny: int) -> str:
    """A text where ``nx`` groups have ``x`` and ``ny`` have ``y``: constant, or a slot with the majority vote (a text of over half is never lost)."""
    if x == y and not is_slot(x):
        return x
    (a, v), (b, w) = _vote(x, nx), _vote(y, ny)
    if a == b:
        v, w = v + w, 0
    text, votes = (a, v - w) if v >= w else (b, w - v)
    return f"{SLOT}{votes}{SLOT}{text}" if votes else SLOT


def _fold(kids: list, raw: bool = False) -> list:
    """Merge runs of neighbours with one key into repeated groups; ``raw`` text is decoded, blank text dropped."""
    out: list = []
    for k in kids:
        if isinstance(k, str):
            if raw:
                k = _squash(k).replace(SLOT, "\ufffd")
            if k:
                out.append(k)
        elif out and isinstance(out[-1], Group) and out[-1].key == k.key:
            out[-1] = align(out[-1], k)
            out[-1].repeated = True
        else:
            out.append(k)
    return out


def template(group: Group, depth: int = 0) -> Group:
    """A page's own wrapper: the tree with repeats folded."""
    out = Group(group.tag, group.words)
    out.optional, out.repeated = group.optional, group.repeated
    if depth >= ALIGN_DEPTH:
        out.kids = _fold([" ".join(k for g in _groups(group) for k in g.kids if isinstance(k, str))], raw=True)
    else:
        out.kids = _fold([k if isinstance(k, str) else template(k, depth + 1) for k in group.kids], raw=True)
    return out


def align(a: Group, b: Group) -> Group:
    """Generalise two groups of one key so that both fit."""
    out = Group(a.tag, a.words)
    out.optional, out.repeated, out.n = a.optional or b.optional, a.repeated or b.repeated, a.n + b.n
    keys = [["#text" if isinstance(k, str) else k.key for k in g.kids] for g in (a, b)]
    pair = lambda x, y: _meet(x, a.n, y, b.n) if isinstance(x, str) else align(x, y)
    if keys[0] == keys[1]:
        out.kids = [pair(x, y) for x, y in zip(a.kids, b.kids)]
        return out
    kids: list = []

    def spare(k, own: int, other: int):
        if isinstance(k, str):
            text, votes = _vote(k, own)
            return f"{SLOT}{votes - other}{SLOT}{text}" if votes > other else SLOT
        k.optional = True
        return k

    for op, a0, a1, b0, b1 in SequenceMatcher(None, *keys, autojunk=False).get_opcodes():
        if op == "equal":
            kids += [pair(x, y) for x, y in zip(a.kids[a0:a1], b.kids[b0:b1])]
        else:
            kids += [spare(k, a.n, b.n) for k in a.kids[a0:a1]] + [spare(k, b.n, a.n) for k in b.kids[b0:b1]]
    out.kids = _fold(kids)
    return out


def packed(group: Group) -> list:
    """A wrapper as plain lists."""
    return [group.tag, group.words, int(group.optional) + 2 * int(group.repeated), group.n, [k if isinstance(k, str) else packed(k) for k in group.kids]]


def unpacked(x: list) -> Group:
    out = Group(x[0], tuple(x[1]))
    out.optional, out.repeated, out.n = bool(x[2] & 1), bool(x[2] & 2), x[3]
    out.kids = [k if isinstance(k, str) else unpacked(k) for k in x[4]]
    return out


def skeleton(group: Group) -> int:
    """Signed hash of a page's wrapper without its texts: pages of one skeleton align place by place."""
    out: list[str] = []

    def walk(g: Group) -> None:
        out.append(f"<{g.key}+" if g.repeated else f"<{g.key}?" if g.optional else f"<{g.key}")
        for k in g.kids:
            if isinstance(k, str):
                out.append("#")
            else:
                walk(k)
        out.append(">")

    walk(group)
    return xxhash.xxh64_intdigest("\n".join(out)) - (1 << 63)


def expression(group: Group) -> str:
    """The wrapper as a union-free regular expression."""
    inner = "".join("#text" if is_slot(k) else k if isinstance(k, str) else expression(k) for k in group.kids)
    body = inner if group.tag == "#root" else f"<{group.key}>{inner}" + f"</{group.tag}>" * (group.tag not in VOID)
    mark = ("+" if group.repeated else "") + ("?" if group.optional else "")
    return f"({body}){mark}" if mark else body


def _groups(group: Group) -> Iterator[Group]:
    todo = [group]
    while todo:
        g = todo.pop()
        yield g
        todo += [k for k in reversed(g.kids) if isinstance(k, Group) and not k.boiler]


SLOT_WEIGHT = 50  #: characters that a slot counts for


def _weight(group: Group, slotted: bool = False) -> int:
    """Text below a group, boilerplate left out; in a wrapper with slots (``slotted``) constant text counts only inside prose."""
    return sum(SLOT_WEIGHT if is_slot(k) else len(k) if not slotted or g.tag in PROSE else 0 for g in _groups(group) for k in g.kids if isinstance(k, str))


def _rank(g: Group) -> int | None:
    """0 an article, 1 the main part, 2 a content class, None anything else."""
    words = {w for x in g.words for w in re.split(r"[-_]", x)}
    return 0 if g.tag == "article" else 1 if g.tag == "main" or "main" in g.words else 2 if g.tag in ("div", "section", "td") and words & CONTENT_WORDS else None


def content_key(wrapper: Group) -> tuple[str, bool]:
    """Key of the content group, and whether the page names it: article, main, a content class, else the deepest group that holds most of the
    prose, else the body."""
    found: dict[int, list[Group]] = {}
    slotted = False
    for g in _groups(wrapper):
        slotted = slotted or any(map(is_slot, g.kids))
        rank = _rank(g)
        if rank is not None:
            found.setdefault(rank, []).append(g)
    weight = lambda g: _weight(g, slotted)
    if found:
        return max(found[min(found)], key=weight).key, True
    best = next((g for g in _groups(wrapper) if g.tag == "body"), wrapper)
    while True:  # walk down while one child holds nearly all
        total = weight(best)
        inner = [k for k in best.kids if isinstance(k, Group) and not k.boiler and k.tag in ("div", "section", "table", "tbody", "tr", "td", "center")]
        top = max(inner, key=weight, default=None)
        if top is None or top.repeated or weight(top) < 0.8 * total:
            return best.key, False
        best = top


def shape(tree: Group) -> int:
    """Page type: a signed hash of the keys of the upper groups and of the content groups, boilerplate left out, digits alike."""
    keys = set()
    todo = [(tree, 0)]
    while todo:
        g, depth = todo.pop()
        if depth <= SHAPE_DEPTH or _rank(g) is not None:
            keys.add(re.sub(r"[0-9]+", "#", g.key))
        todo += [(k, depth + 1) for k in g.kids if isinstance(k, Group) and not k.boiler]
    return xxhash.xxh64_intdigest(" ".join(sorted(keys))) - (1 << 63)


def summary(wrapper: Group, pages: int) -> str:
    """What extraction needs of a wrapper, as JSON: the content key, and where the page does not name its content the texts outside prose that ``pages``
    different pages (two at least) share, or nearly all of them: candidates for template texts."""
    key, named = content_key(wrapper)
    fixed: set[str] = set()
    if pages >= 2 and not named:
        for g in _groups(wrapper):
            if g.tag not in PROSE and g.tag in BLOCK:
                # a text of the least share keeps all votes but two for each page without it
                fixed.update(t for t, v in (_vote(k, g.n) for k in g.kids if isinstance(k, str)) if t and v >= (2 * TEMPLATE_SHARE - 1) * g.n)
    return json.dumps({"key": key, "fixed": sorted(fixed)})


def infer(pages: list[str]) -> Group:
    """Wrapper of the token streams of one host; equal pages count once."""
    out = None
    for p in dict.fromkeys(pages):
        t = template(parse(p))
        out = t if out is None else align(out, t)
    return out or Group("#root")


def blocks(group: Group, fixed: frozenset[str] = frozenset()) -> list[str]:
    """Text blocks of a group in page order, boilerplate groups and the template's constant texts left out."""
    out: list[str] = []
    now: list[str] = []

    def flush(prose: bool) -> None:
        text = _squash("".join(now))
        now.clear()
        if text and (prose or text not in fixed):
            out.append(text)

    todo: list = [(group, 0, False)]
    while todo:
        g, i, prose = todo.pop()
        if i == 0 and g.tag in BLOCK:
            flush(prose)
        prose = prose or g.tag in PROSE
        while i < len(g.kids):
            k = g.kids[i]
            i += 1
            if isinstance(k, str):
                now.append(k)
            elif k.tag in ("br", "wbr", "img", "input"):
                now.append(" " if k.tag != "wbr" else "")
            elif not k.boiler:
                todo.append((g, i, prose))
                todo.append((k, 0, prose))
                break
            elif k.tag in BLOCK:
                flush(prose)
        else:
            if g.tag in BLOCK or not todo:
                flush(prose)
    return out


def _outermost(tree: Group, key: str) -> list[Group]:
    """Groups of a key in page order, those inside another or inside boilerplate left out."""
    found: list[Group] = []
    todo = [tree]
    while todo:
        g = todo.pop()
        if g.key == key:
            found.append(g)
        else:
            todo += [k for k in reversed(g.kids) if isinstance(k, Group) and not k.boiler]
    return found


def read(tree: Group, wrapper: str | None) -> tuple[list[Group], frozenset[str]]:
    """Content groups of a page read through a wrapper summary, and its template texts; without a fitting one, through the page's own."""
    known = json.loads(wrapper) if wrapper else None
    found = _outermost(tree, known["key"]) if known else []
    if not found:
        known = json.loads(summary(template(tree), 1))
        found = _outermost(tree, known["key"]) or [tree]
    return found, frozenset(known["fixed"])


def extract(html: str | None, wrapper: str | None) -> str:
    """Main text of a page: the blocks of all its outermost content groups."""
    return main_text(parse(html), wrapper) if html else ""


def main_text(tree: Group, wrapper: str | None) -> str:
    found, fixed = read(tree, wrapper)
    return "\n".join(b for g in found for b in blocks(g, fixed))


def host_of(url):
    """Lower-case host of a url column, '' where there is none."""
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1)), F.lit(""))


_ALIGNED = "host string, shape long, part int, skeleton long, lo long, hi long, tree string"
_TYPES = (pa.string(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.string())
_NAMES = [x.split()[0] for x in _ALIGNED.split(", ")]


def _aligned(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), _TYPES)], _NAMES)


def _page_templates(pages: DataFrame) -> DataFrame:
    """Of all pages (host, html): the wrapper of each host, shape and skeleton as far as a task has seen it, with the least and greatest page hash."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[tuple[str, int, int], list] = {}
        held = 0

        def rows() -> list[tuple]:
            return [(host, kind, bone % PARTS, bone, lo, hi, json.dumps(packed(t))) for (host, kind, bone), (lo, hi, t) in seen.items()]

        for b in batches:
            for host, html in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                tree = parse(html)
                t = template(tree)
                h = xxhash.xxh64_intdigest(html) - (1 << 63)
                key = (host, shape(tree), skeleton(t))
                own = seen.get(key)
                if own is None:
                    seen[key] = [h, h, t]
                    held += len(html)
                else:
                    own[:] = [min(own[0], h), max(own[1], h), align(own[2], t)]
            if held > BROADCAST_BYTES:  # hand on what is there
                yield _aligned(rows())
                seen.clear()
                held = 0
        if seen:
            yield _aligned(rows())

    return pages.filter(F.col("html").isNotNull() & (F.length("html") > 0)).select("host", "html").mapInArrow(run, _ALIGNED)


def _merged(rows: DataFrame, by: list[str]) -> DataFrame:
    """One wrapper for the rows of each ``by``: equal skeletons first, then one after another in the order of their hashes, two of like size at a time."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key = bone = None
        lo = hi = 0
        stack: list[tuple[int, Group]] = []  # (rank, wrapper), ranks falling

        def pushed(rank: int, t: Group) -> None:
            while stack and stack[-1][0] == rank:
                t, rank = align(stack.pop()[1], t), rank + 1
            stack.append((rank, t))

        def whole() -> tuple:
            t = stack.pop()[1]
            while stack:
                t = align(stack.pop()[1], t)
            return (key[0], key[1], key[2] if len(by) > 2 else 0, 0, lo, hi, json.dumps(packed(t)))

        last = None  # the wrapper of the skeleton at hand
        for b in batches:
            out = []
            for host, kind, part, s, a, z, tree in zip(*(c.to_pylist() for c in b.columns)):
                now = (host, kind, part)[: len(by)]
                order = s if len(by) > 2 else part
                t = unpacked(json.loads(tree))
                if now == key and order == bone:
                    last = align(last, t)
                    lo, hi = min(lo, a), max(hi, z)
                    continue
                if last is not None:
                    pushed(0, last)
                if now != key:
                    if stack:
                        out.append(whole())
                    key, lo, hi = now, a, z
                bone, last = order, t
                lo, hi = min(lo, a), max(hi, z)
            if out:
                yield _aligned(out)
        if last is not None:
            pushed(0, last)
            yield _aligned([whole()])

    return rows.repartition(parts, *by).sortWithinPartitions("host", "shape", "part", "skeleton", "lo", "hi", "tree").mapInArrow(run, _ALIGNED)


def host_wrappers(pages: DataFrame) -> DataFrame:
    """``host``, ``shape``, ``wrapper`` (summary) and ``pattern`` of every page type of (page_id, url, html), from all its pages."""

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            trees = [unpacked(json.loads(x)) for x in b.column(4).to_pylist()]
            different = [1 if lo == hi else 2 for lo, hi in zip(b.column(2).to_pylist(), b.column(3).to_pylist())]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(list(map(summary, trees, different)), pa.string()), pa.array(list(map(expression, trees)), pa.string())], ["host", "shape", "wrapper", "pattern"])

    read = _page_templates(pages.select(host_of(F.col("url")).alias("host"), "html"))
    types = _merged(_merged(read, ["host", "shape", "part"]), ["host", "shape"])
    return types.select("host", "shape", "lo", "hi", "tree").mapInArrow(learn, "host string, shape long, wrapper string, pattern string")


def _through(rows: DataFrame, wrappers: DataFrame, small: bool, handle, schema: str) -> DataFrame:
    """Run ``handle`` over batches of (row, tree, shape, wrapper) of rows (page_id, url, host, html); its tuples make rows of ``schema``."""
    fields = [(f.name, pa.string() if f.dataType.simpleString() == "string" else pa.int64()) for f in rows.sparkSession.createDataFrame([], schema).schema]

    def out(found: list) -> pa.RecordBatch:
        cols = list(zip(*found)) or [()] * len(fields)
        return pa.RecordBatch.from_arrays([pa.array(x, t) for x, (_, t) in zip(cols, fields)], [n for n, _ in fields])

    if small:
        shared = rows.sparkSession.sparkContext.broadcast({(r["host"], r["shape"]): r["wrapper"] for r in wrappers.collect()})

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            known = shared.value
            for b in batches:
                told = []
                for row in zip(*(c.to_pylist() for c in b.columns)):
                    tree = parse(row[3]) if row[3] else None
                    kind = shape(tree) if tree else 0
                    told.append((row, tree, kind, known.get((row[2], kind))))
                yield out(handle(told))

        return rows.mapInArrow(run, schema)

    def shapes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([shape(parse(x)) if x else 0 for x in b.column(3).to_pylist()], pa.int64())], ["page_id", "url", "host", "html", "shape"])

    def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield out(handle([(row, parse(row[3]) if row[3] else None, row[4], row[5]) for row in zip(*(c.to_pylist() for c in b.columns))]))

    shaped = rows.mapInArrow(shapes, "page_id long, url string, host string, html string, shape long").join(wrappers, ["host", "shape"], "left")
    return shaped.select("page_id", "url", "host", "html", "shape", "wrapper").mapInArrow(joined, schema)


def _tally(told: list) -> list[tuple]:
    """How many pages of a type hold each candidate text as a block outside prose; number -1 counts the pages."""
    counts: dict[tuple, int] = {}
    for row, tree, kind, wrapper in told:
        fixed = json.loads(wrapper)["fixed"] if wrapper else []
        if tree and fixed:
            found, _ = read(tree, wrapper)
            here = {b for g in found for b in blocks(g)}
            for k in (-1, *(i for i, x in enumerate(fixed) if x in here)):
                counts[row[2], kind, k] = counts.get((row[2], kind, k), 0) + 1
    return [(*key, n) for key, n in counts.items()]


def _proven(wrapper: str, counts: list) -> str:
    """A wrapper with the template texts that enough pages repeat."""
    known = json.loads(wrapper)
    seen = {r["k"]: r["n"] for r in counts or []}
    known["fixed"] = [x for i, x in enumerate(known["fixed"]) if seen.get(i, 0) >= max(2, TEMPLATE_SHARE * seen.get(-1, 0))]
    return json.dumps(known)


def extract_pages(pages: DataFrame) -> DataFrame:
    """``page_id, url, host, text, n_chars`` of every page."""
    short_batches(pages.sparkSession)
    rows = pages.select(F.col("page_id").cast("long"), "url", host_of(F.col("url")).alias("host"), "html")
    wrappers = cut(host_wrappers(pages).select("host", "shape", "wrapper"))
    told = wrappers.agg(F.sum(F.length("wrapper") + F.length("host") + 8).alias("b"), F.count_if(~F.col("wrapper").contains('"fixed": []')).alias("open")).first()
    small = (told["b"] or 0) <= BROADCAST_BYTES
    if told["open"]:
        counts = _through(rows, wrappers, small, _tally, "host string, shape long, k long, n long").groupBy("host", "shape", "k").agg(F.sum("n").alias("n"))
        listed = counts.groupBy("host", "shape").agg(F.collect_list(F.struct("k", "n")).alias("counts"))
        prove = F.udf(_proven, "string", useArrow=False)  # one call a page type
        wrappers = cut(wrappers.join(listed, ["host", "shape"], "left").select("host", "shape", prove("wrapper", "counts").alias("wrapper")))

    def texts(told: list) -> list[tuple]:
        found = [(row, main_text(tree, wrapper) if tree else "") for row, tree, _, wrapper in told]
        return [(*row[:3], text, len(text)) for row, text in found]

    return _through(rows, wrappers, small, texts, "page_id long, url string, host string, text string, n_chars long")
