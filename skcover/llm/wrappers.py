"""Main text of web pages by inferred wrappers.

A page is read as a stream of tags and texts and, with implied ends supplied, as a tree.  Pages of
one host are aligned iteratively: children of matching elements are matched in order, what one
side lacks becomes optional, neighbours that match each other become one repeated group, and
texts become slots.  The result is a union-free regular expression of tags: literals,
``( ... )?``, ``( ... )+`` and slots, no alternatives.  Its size follows the template and not the
pages, so every task folds its own pages, equal results unite, and a host's few different ones are
folded at the end.

Every page is then read along its host's wrapper, so that each text falls into a unit (block element)
of it, and units are judged once a host: by the elements they stand in, whether they are literals of
the template, and by the share of link text in repeated groups.  A page's text is what its wrapper's
content units hold, block by block.
"""

from __future__ import annotations

import html
import json
import re
from bisect import bisect_left, bisect_right
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, slices

#: Element names of the HTML standard, by how they are read.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe xmp".split())
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header "
    "hgroup hr html legend li main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead title tr ul".split()
)
#: Elements whose open paragraph ends where they start.
ENDS_P = BLOCK - frozenset("body caption dd dt head html legend li optgroup option td th tr tbody thead tfoot title".split())
IMPLIED = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "tbody": ("tbody", "thead", "tr", "td", "th"), "tfoot": ("tbody", "tr", "td", "th")}
FENCE = frozenset("table ul ol dl select body html".split())
#: Elements, and words of classes, ids and roles, whose slots are never main text.
SIDE = frozenset("aside button canvas dialog footer form head header iframe input label menu nav noscript object script select style svg template textarea title".split())
SIDE_WORDS = frozenset(
    "ad ads adbox advert advertisement advertising banner breadcrumb breadcrumbs captcha comment comments consent cookie cookies disclaimer disqus feedback footer gdpr header "
    "login masthead menu modal nav navbar navigation newsletter notice notification overlay pagination pager popup promo promotion reader-comments recommended related reply replies respond search share sharing sidebar signup "
    "skip social sponsor sponsored subscribe subscription tags teaser toolbar widget complementary contentinfo dialog".split()
)
#: Words of classes, ids and roles of main regions that are no <article> or <main>.
MAIN_WORDS = frozenset("article article-body article-content article-text content entry-content main main-content page-content post post-body post-content story story-body".split())

DEPTH = 150
#: Partial wrappers of a host are united in up to so many tasks before they are united in one.
FAN = 64
#: Hosts whose wrappers a task holds at once.
HOSTS = 5_000
#: A literal is the same in so many pages of different content; copies of a page count once.
DIFFERENT = 3
_TAG = re.compile(r"<(/?)([A-Za-z][^\s/>]*+)((?:\"[^\"]*+\"|'[^']*+'|[^'\">])*+)>")
_BARE = re.compile(r"<(/?)([A-Za-z][^\s/>]*+)([^>]*+)>")
_NAMED = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_DIGITS = re.compile(r"\d+")


def _short(key: str) -> str:
    """Keys over 96 characters as their name, the words that ``rank`` knows and a hash of the whole key."""
    if len(key) <= 96:
        return key
    name, *words = re.split(r"[.#@]", key)
    known = sorted({w for w in words if w in SIDE_WORDS or w in MAIN_WORDS})
    return ".".join([name, *known]) + f"#{xxhash.xxh64_hexdigest(key.encode('utf-8', 'surrogatepass'))}"


def tokens(page: str) -> Iterator[tuple[str, str]]:
    """(kind, value): "<" a start tag's key, "/" an end tag's name, "#" raw text."""
    at, n = 0, len(page)
    while at < n:
        lt = page.find("<", at)
        if lt < 0:
            yield "#", page[at:]
            return
        if lt > at:
            yield "#", page[at:lt]
        nxt = page[lt + 1 : lt + 2]
        if nxt == "!" or nxt == "?":
            if page.startswith("<!--", lt):
                end = page.find("-->", lt + 4 if not page.startswith(("<!-->", "<!--->"), lt) else lt + 2)
                at = n if end < 0 else end + 3
            else:
                end = page.find(">", lt)
                at = n if end < 0 else end + 1
            continue
        m = _TAG.match(page, lt) or _BARE.match(page, lt)
        if not m:
            if nxt == "/":  # no name: a comment to the next ">"
                end = page.find(">", lt)
                if end < 0:
                    return
                at = end + 1
                continue
            if nxt.isascii() and nxt.isalpha():  # a tag that never ends
                return
            yield "#", "<"
            at = lt + 1
            continue
        at = m.end()
        name = m[2].lower()
        if m[1]:
            yield "/", name
            continue
        key = name
        if m[3] and "=" in m[3]:
            named = {k.lower(): a or b or c for k, a, b, c in _NAMED.findall(m[3])}
            if named:
                words = sorted(set(named.get("class", "").lower().split()))
                key += "".join(f".{w}" for w in words) + "".join(f"{s}{named[k].lower().strip()}" for s, k in (("#", "id"), ("@", "role")) if named.get(k))
                key = _short(_DIGITS.sub("0", re.sub(r"[\s/|]+", "_", key)))
        yield "<", key
        if name in RAW:
            end = re.compile(rf"</{name}(?=[\s/>])", re.I).search(page, at)
            at = end.start() if end else n


def _name(key: str) -> str:
    return re.split(r"[.#@]", key, maxsplit=1)[0]


def walk(page: str) -> Iterator[tuple[str, tuple[str, ...], str]]:
    """Events in page order with ends supplied: ("<", path, ""), ("/", path, ""), ("#", path, text).

    Below ``DEPTH`` elements are read as parts of the element there, without losing text."""
    stack: list[str] = []
    names: list[str] = []
    path: tuple[str, ...] = ()

    def close(to: int) -> Iterator[tuple[str, tuple[str, ...], str]]:
        nonlocal path
        while len(stack) > to:
            yield "/", path, ""
            stack.pop()
            names.pop()
            path = path[:-1] if len(stack) < DEPTH else path

    for kind, value in tokens(page):
        if kind == "#":
            yield "#", path, value
        elif kind == "<":
            name = _name(value)
            if name in ENDS_P and "p" in names:
                yield from close(len(names) - 1 - names[::-1].index("p"))
            elif name in IMPLIED:
                for i in range(len(names) - 1, -1, -1):
                    if names[i] in IMPLIED[name]:
                        yield from close(i)
                        break
                    if names[i] in FENCE:
                        break
            own = (*path, value) if len(stack) < DEPTH else path
            if name in VOID:
                yield "<", own, ""
                yield "/", own, ""
            else:
                stack.append(value)
                names.append(name)
                path = own
                yield "<", path, ""
        elif value in names:
            yield from close(len(names) - 1 - names[::-1].index(value))
    yield from close(0)


# ---- wrappers: a node is [key, times, children]; times is "", "?", "+" or "*"; "#" is a slot


def tree(page: str) -> list:
    """The page as a wrapper of its own, with neighbours that match folded into repeated groups."""
    root: list = ["", "", []]
    stack = [root]
    for kind, path, value in walk(page):
        if kind == "<":
            if len(stack) > DEPTH:
                stack.append(stack[-1])
                continue
            node = [path[-1], "", []]
            stack[-1][2].append(node)
            stack.append(node)
        elif kind == "/":
            done = stack.pop()
            if done is not stack[-1]:
                done[2] = _fold(done[2])
        elif value.strip() and (not stack[-1][2] or stack[-1][2][-1][0] != "#"):
            stack[-1][2].append(["#", "", []])
    root[2] = _fold(root[2])
    return root


def _fold(children: list) -> list:
    """Runs of one or two matching neighbours as repeated groups."""
    out: list = []
    for c in children:
        if out and out[-1][0] == c[0]:
            out[-1] = _union(out[-1], c, repeated=True)
        elif len(out) > 2 and out[-2][0] == c[0] and out[-3][0] == out[-1][0] and c[0] != "#":
            # x y x y: the second x joins the first, a y that follows joins its own
            out[-3] = _union(out[-3], out[-1], repeated=True)
            out.pop()
            out[-1] = _union(out[-1], c, repeated=True)
        else:
            out.append(c)
    return out


def _times(a: str, b: str, repeated: bool) -> str:
    optional = "?" in (a, b) or "*" in (a, b)
    many = repeated or "+" in (a, b) or "*" in (a, b)
    return ("*" if optional else "+") if many else ("?" if optional else "")


def _optional(node: list) -> list:
    return [node[0], _times(node[1], "?", False), node[2]]


def _union(a: list, b: list, repeated: bool = False) -> list:
    return [a[0], _times(a[1], b[1], repeated), align(a[2], b[2])]


#: Cells up to which a stretch of children is matched by its longest common subsequence.
CELLS = 20_000


def _pairs(a: list[str], b: list[str]) -> list[tuple[int, int]]:
    """Places of equal keys, rising on both sides.  Long stretches are parted at the keys that each side has once
    (the longest rising run of them), short ones matched by their longest common subsequence, and what is long
    and has no such key in one pass, each key with its next one: the work stays near the number of children."""
    out: list[tuple[int, int]] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        a0, a1, b0, b1 = todo.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            out.append((a0, b0))
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            out.append((a1, b1))
        if a0 == a1 or b0 == b1:
            continue
        if (a1 - a0) * (b1 - b0) <= CELLS:
            out += _common(a, b, a0, a1, b0, b1)
            continue
        times, where = Counter(a[a0:a1]), Counter(b[b0:b1])
        at = {k: j for j, k in enumerate(b[b0:b1], b0) if where[k] == 1}
        anchors = _rising([(i, at[k]) for i, k in enumerate(a[a0:a1], a0) if times[k] == 1 and k in at])
        if anchors:
            i0, j0 = a0, b0
            for i, j in [*anchors, (a1, b1)]:
                todo.append((i0, i, j0, j))
                i0, j0 = i + 1, j + 1
            out += anchors
            continue
        places: dict[str, list[int]] = {}
        for j in range(b0, b1):
            places.setdefault(b[j], []).append(j)
        last = b0 - 1
        for i in range(a0, a1):
            own = places.get(a[i], ())
            n = bisect_right(own, last)
            if n < len(own):
                last = own[n]
                out.append((i, last))
    return sorted(out)


def _common(a: list[str], b: list[str], a0: int, a1: int, b0: int, b1: int) -> list[tuple[int, int]]:
    """The longest common subsequence of two stretches, as places."""
    best = [[0] * (b1 - b0 + 1) for _ in range(a1 - a0 + 1)]
    for x in range(a1 - a0 - 1, -1, -1):
        row, below, key = best[x], best[x + 1], a[a0 + x]
        for y in range(b1 - b0 - 1, -1, -1):
            row[y] = below[y + 1] + 1 if key == b[b0 + y] else max(below[y], row[y + 1])
    x = y = 0
    out = []
    while x < a1 - a0 and y < b1 - b0:
        if a[a0 + x] == b[b0 + y]:
            out.append((a0 + x, b0 + y))
            x, y = x + 1, y + 1
        elif best[x + 1][y] >= best[x][y + 1]:
            x += 1
        else:
            y += 1
    return out


def _rising(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The longest run of pairs (sorted by their first) that rises in the second."""
    tops: list[int] = []
    ends: list[int] = []
    back: list[int] = []
    for n, (_, j) in enumerate(pairs):
        k = bisect_left(tops, j)
        back.append(ends[k - 1] if k else -1)
        if k == len(tops):
            tops.append(j)
            ends.append(n)
        else:
            tops[k], ends[k] = j, n
    out = []
    n = ends[-1] if ends else -1
    while n >= 0:
        out.append(pairs[n])
        n = back[n]
    return out[::-1]


def align(a: list, b: list) -> list:
    """Two children lists as one: matching keys in order, the rest optional."""
    out: list = []
    x = y = 0
    for i, j in [*_pairs([n[0] for n in a], [n[0] for n in b]), (len(a), len(b))]:
        out += [_optional(c) for c in (*a[x:i], *b[y:j])]
        if i < len(a):
            out.append(_union(a[i], b[j]))
        x, y = i + 1, j + 1
    return _fold(out)


def expression(node: list) -> str:
    """A wrapper as a regular expression over tags, for reading."""
    inner = " ".join(map(expression, node[2]))
    own = "#" if node[0] == "#" else f"<{node[0]}> {inner} </>" if node[0] else inner
    return f"( {own} ){node[1]}" if node[1] else own


# ---- slots


def rank(path: tuple[str, ...]) -> int:
    """3 in an article, 2 in a main region, 1 elsewhere in the body, 0 never main text."""
    best = 1
    for key in path:
        name, *words = re.split(r"[.#@]", key)
        if name in SIDE:
            return 0
        if name in ("article", "main"):
            best = max(best, 3 if name == "article" else 2)
        elif name not in ("html", "body") and words:
            if any(w in MAIN_WORDS for w in words):
                best = max(best, 2)
            elif any(w in SIDE_WORDS for w in words):
                return 0
    return best


@dataclass(eq=False, slots=True)
class Place:
    """An element of a wrapper: what its own text ranks, the unit (nearest block element) it belongs to,
    whether a link holds it, whether it or an element around it is optional or repeats, whether it may
    come again itself, and its children by key."""

    key: str
    unit: int
    rank: int
    link: bool
    optional: bool
    many: bool
    again: bool
    kids: list
    at: dict


def form(wrapper: list) -> Place:
    """A wrapper as places, units numbered in its own order."""
    n = 0

    def place(node: list, path: tuple[str, ...], up: Place | None) -> Place:
        nonlocal n
        name = _name(node[0])
        own = up is None or name in BLOCK
        unit = n if own else up.unit
        n += own
        found = Place(node[0], unit, rank(path), name == "a" or bool(up and up.link), node[1] in ("?", "*") or bool(up and up.optional), node[1] in ("+", "*") or bool(up and up.many), node[1] in ("+", "*"), [], {})
        for c in node[2]:
            if c[0] != "#":
                found.at.setdefault(c[0], []).append(len(found.kids))
                found.kids.append(place(c, (*path, c[0]), found))
        return found

    return place(wrapper, (), None)


def match(page: str, whole: Place | None) -> Iterator[tuple[str, tuple[str, ...], str, Place | None]]:
    """``walk`` with the wrapper's place of every event, by reading the page along the wrapper's children:
    the next child of that key, the same one again if it repeats, an earlier one where groups alternate.
    What the wrapper does not know has no place."""
    stack: list[list] = [[whole, 0]]
    for kind, path, value in walk(page):
        if kind == "<":
            if len(stack) > DEPTH:
                stack.append(stack[-1])
            else:
                top = stack[-1]
                found = None
                if top[0] is not None and (every := top[0].at.get(path[-1])):
                    i = next((i for i in every if i >= top[1]), every[-1])
                    found = top[0].kids[i]
                    top[1] = i if found.again else i + 1
                stack.append([found, 0])
            yield kind, path, value, stack[-1][0]
        elif kind == "/":
            yield kind, path, value, stack[-1][0]
            stack.pop()
        else:
            yield kind, path, value, stack[-1][0]


def units(page: str, whole: Place) -> dict[tuple[int, int], list]:
    """For each unit and rank of the page's matched text: characters, of them in links, a hash of the
    texts, and whether the unit is optional and whether it repeats."""
    found: dict[tuple[int, int], list] = {}
    for kind, _, value, at in match(page, whole):
        if kind == "#" and at is not None and at.rank and (text := value.strip()):
            u = found.setdefault((at.unit, at.rank), [0, 0, [], at.optional, at.many])
            u[0] += len(text)
            u[1] += len(text) if at.link else 0
            u[2].append(text)
            u[4] |= at.many
    return {k: [c, links, _mark("\n".join(t)), opt, many] for k, (c, links, t, opt, many) in found.items()}


def _mark(text: str) -> int:
    return xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass")) >> 1


def _gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(host, text) to one wrapper for each host of the task, or several where a task has over ``HOSTS``."""
    wrappers: dict[str, list] = {}

    def flush() -> pa.RecordBatch:
        out = pa.record_batch([pa.array(list(wrappers), pa.string()), pa.array([json.dumps(w, ensure_ascii=False) for w in wrappers.values()], pa.string())], names=["host", "form"])
        wrappers.clear()
        return out

    for batch in slices(batches):
        for host, page in zip(batch.column("host").to_pylist(), batch.column("text").to_pylist(), strict=True):
            if not page:
                continue
            own = tree(page)
            wrappers[host] = align([wrappers[host]], [own])[0] if host in wrappers else own
        if len(wrappers) > HOSTS:
            yield flush()
    yield flush()


def _settle(rows: pd.DataFrame) -> pd.DataFrame:
    """One host's different partial wrappers to its wrapper."""
    whole = None
    for text in sorted(rows["form"]):
        own = json.loads(text)
        whole = own if whole is None else align([whole], [own])[0]
    return pd.DataFrame({"host": [rows["host"].iloc[0]], "form": [json.dumps(whole, ensure_ascii=False)]})


class _Forms:
    """Wrappers by host as a task needs them, from a shared table or from the rows' own column."""

    def __init__(self, shared) -> None:
        self.shared, self.known = shared, {}

    def get(self, host: str, own: str | None, read):
        if host not in self.known:
            if len(self.known) > 10_000:
                self.known.clear()
            text = self.shared.value.get(host) if self.shared else own
            self.known[host] = read(text) if text else None
        return self.known[host]


def _beside(rows: DataFrame, forms: DataFrame):
    """``rows`` (with a host) beside the wrappers' column ``form``: (rows, broadcast or None)."""
    size = forms.agg(F.sum(F.octet_length("form") + F.octet_length("host"))).first()[0] or 0
    if size > BROADCAST_BYTES:
        return rows.join(forms.select("host", "form"), "host", "left"), None
    shared = rows.sparkSession.sparkContext.broadcast({r["host"]: r["form"] for r in forms.select("host", "form").collect()})
    return rows.withColumn("form", F.lit(None).cast("string")), shared


def _measured(batches: Iterator[pa.RecordBatch], shared) -> Iterator[pa.RecordBatch]:
    """(host, text, form) to the figures of the units that the pages' texts stand in."""
    figures: dict[tuple, list] = {}
    forms = _Forms(shared)
    kinds = [pa.list_(pa.int64())] + [pa.int64()] * 4 + [pa.bool_()] * 2
    names = ["host", "unit", "k", "contents", "chars", "links", "low", "high", "opt", "many"]

    def flush() -> pa.RecordBatch:
        columns = [pa.array([x[0] for x in figures], pa.string()), *(pa.array([x[i] for x in figures], pa.int64()) for i in (1, 2)), *(pa.array([f[i] for f in figures.values()], t) for i, t in enumerate(kinds))]
        figures.clear()
        return pa.record_batch(columns, names=names)

    for batch in slices(batches):
        if len(figures) > 50 * HOSTS:
            yield flush()
        for host, page, own in zip(*(batch.column(c).to_pylist() for c in ("host", "text", "form")), strict=True):
            whole = forms.get(host, own, lambda text: form(json.loads(text))) if page else None
            if whole is None:
                continue
            found = units(page, whole)
            content = _mark(repr(sorted((*k, u[2]) for k, u in found.items())))
            for (unit, k), (chars, links, mark, opt, many) in found.items():
                f = figures.setdefault((host, unit, k), [[], 0, 0, mark, mark, opt, many])
                if len(f[0]) < DIFFERENT and content not in f[0]:
                    f[0].append(content)
                f[1:] = f[1] + chars, f[2] + links, min(f[3], mark), max(f[4], mark), f[5] or opt, f[6] or many
    yield flush()


def infer(pages: DataFrame, host_col: str = "host", html_col: str = "html") -> DataFrame:
    """(host, wrapper, form, ranks): each host's wrapper as an expression and as JSON, and the units of it
    (as "unit.rank" in a JSON list) that hold no main text.

    Every page is read along its host's wrapper.  A unit is no main text if its text is a literal of the
    template over pages of different content (in main regions only where no page may lack it), or mostly links (in main regions only
    inside a repeated group)."""
    slim = pages.select(F.coalesce(F.col(f"`{host_col}`"), F.lit("")).alias("host"), F.col(f"`{html_col}`").cast("string").alias("text"))
    partial = cut(slim.mapInArrow(_gather, "host string, form string"), "wrapper-parts").distinct()
    # a host's partial wrappers are united in as many tasks first
    some = partial.groupBy("host", F.pmod(F.xxhash64("form"), F.lit(FAN)).alias("part")).applyInPandas(_settle, "host string, form string").distinct()
    forms = cut(some.groupBy("host").applyInPandas(_settle, "host string, form string"), "wrapper-forms")
    rows, shared = _beside(slim, forms)
    figures = rows.select("host", "text", "form").mapInArrow(lambda it: _measured(it, shared), "host string, unit long, k long, contents array<long>, chars long, links long, low long, high long, opt boolean, many boolean")
    judged = figures.groupBy("host", "unit", "k").agg(F.size(F.array_distinct(F.flatten(F.collect_list("contents")))).alias("pages"), *(F.sum(c).alias(c) for c in ("chars", "links")), F.min("low").alias("low"), F.max("high").alias("high"), F.bool_or("opt").alias("opt"), F.bool_or("many").alias("many"))
    literal = (F.col("low") == F.col("high")) & (F.col("pages") >= DIFFERENT) & ((F.col("k") == 1) | ~F.col("opt"))
    linked = (2 * F.col("links") > F.col("chars")) & ((F.col("k") == 1) | F.col("many"))
    side = judged.where(literal | linked).groupBy("host").agg(F.to_json(F.array_sort(F.collect_list(F.concat_ws(".", "unit", "k")))).alias("ranks"))
    shown = F.udf(lambda text: expression(json.loads(text)), "string")
    return forms.join(side, "host", "left").select("host", shown("form").alias("wrapper"), "form", F.coalesce("ranks", F.lit("[]")).alias("ranks"))


def main_text(page: str | None, found: tuple[Place, frozenset] | dict | None) -> str:
    """The blocks of the page's best-ranked units, joined by line ends.  ``found`` is the host's wrapper and
    its units without main text; without one the page is read by its own elements."""
    if not page:
        return ""
    whole, side = found or (None, frozenset())
    blocks: list[tuple[int, str]] = []
    open_: dict[int, list[str]] = {}

    def flush() -> None:
        for k, piece in open_.items():
            if text := " ".join("".join(piece).split()):
                blocks.append((k, text))
        open_.clear()

    known: dict[tuple[str, ...], int] = {}
    for kind, path, value, at in match(page, whole):
        if kind == "#":
            if at is not None:
                k = 0 if (at.unit, at.rank) in side else at.rank
            else:
                if path not in known:
                    known[path] = rank(path)
                k = known[path]
            if k:
                open_.setdefault(k, []).append(html.unescape(value) if "&" in value else value)
        else:
            name = _name(path[-1]) if path else ""
            if name in BLOCK:
                flush()
            elif name == "br":
                for piece in open_.values():
                    piece.append(" ")
    flush()
    top = max((k for k, _ in blocks), default=0)
    return "\n".join(t for k, t in blocks if k == top)


def _reader(text: str) -> tuple[Place, frozenset]:
    wrapper, side = text.split("\n", 1)
    return form(json.loads(wrapper)), frozenset(tuple(map(int, x.split("."))) for x in json.loads(side))


#: Wrapper tables up to this size go to every executor; larger ones are joined by host.
BROADCAST_BYTES = 32 << 20


def extract(pages: DataFrame, host_col: str = "host", html_col: str = "html", keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """``keep``, ``text`` and ``n_chars`` of every row.  Null and empty pages have an empty text; a null
    host is a host of its own.  Repeated rows stay; an empty table gives an empty one."""
    found = cut(infer(pages, host_col, html_col), "wrappers")
    slim = pages.select(*(F.col(f"`{c}`").alias(f"k{i}") for i, c in enumerate(keep)), F.coalesce(F.col(f"`{host_col}`"), F.lit("")).alias("host"), F.col(f"`{html_col}`").cast("string").alias("page"))
    kept = [f"k{i}" for i in range(len(keep))]
    # JSON holds no line ends
    rows, shared = _beside(slim, found.select("host", F.concat_ws("\n", "form", "ranks").alias("form")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forms = _Forms(shared)
        for batch in slices(batches, "page"):
            texts = [main_text(page, forms.get(host, own, _reader)) for host, page, own in zip(*(batch.column(c).to_pylist() for c in ("host", "page", "form")), strict=True)]
            yield pa.record_batch([*(batch.column(c) for c in kept), pa.array(texts, pa.string()), pa.array(list(map(len, texts)), pa.int64())], names=[*kept, "text", "n_chars"])

    types = dict(slim.dtypes)
    schema = ", ".join(f"{k} {types[k]}" for k in kept) + ", text string, n_chars long"
    return rows.select(*kept, "host", "page", "form").mapInArrow(run, schema).withColumnsRenamed(dict(zip(kept, keep, strict=True)))
