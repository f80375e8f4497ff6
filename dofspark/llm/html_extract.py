"""HTML extraction: union-free wrappers of hosts, inferred by aligning their pages, and the main text they point to."""

from __future__ import annotations

import bisect
import hashlib
import html
import json
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import released, stored
from .url_filter import host_path

# Element kinds of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q ruby rb rt rp s samp small span strike strong sub sup time tt u var wbr br img svg math nobr".split())
RAW = frozenset("script style noscript template textarea title iframe noembed noframes xmp select svg math canvas object audio video".split())
BOILER = frozenset("nav footer aside form menu dialog button fieldset".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
SAME_CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "tbody": {"thead", "tbody", "tr", "td", "th"}, "tfoot": {"thead", "tbody", "tr", "td", "th"}}
NESTS = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table"}, "th": {"table"}, "tbody": {"table"}, "tfoot": {"table"}, "option": {"select"}}
HINTS = re.compile(r"(?:^|[^a-z])(?:ads?|advert(?:s|isement|ising)?|banner|breadcrumbs?|comments?|commentary|cookies?|consent|disqus|footer|header|masthead|menu|modal|nav(?:bar|igation)?|newsletter|notices?|pagination|pager|popup|promo|related|recommend(?:ed|ations)?|replies|respond|share|sharing|sidebar|social|sponsor(?:ed)?|subscribe|toolbar|widget)(?![a-z])")

#: Markup: comments, declarations, raw-text elements, tags; what is not matched is text.
MARKUP = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|noscript|template|textarea|title|iframe|noembed|noframes|xmp)\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*>.*?(?:</\1\s*>|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*|[^>]*)>",
    re.S | re.I,
)
NAMED = re.compile(r"(?:^|\s)(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)


#: Elements nested deeper count as siblings at this depth; table cells of an alignment beyond which a pass through both sides
#: in order stands in; different pages that a host must have for a text that all its pages share to be its template's.
DEEPEST, CELLS, PAGES = 100, 250_000, 3


class Element:
    __slots__ = ("parts", "sign", "tag")

    def __init__(self, tag: str, sign: str):
        self.tag, self.sign = tag, sign
        self.parts: list = []  # elements, and (text, whether it is a link's)


def parse(page: str | None) -> Element:
    """A tree of block elements; inline ones leave their text. Tags left open end with their parent."""
    root = Element("root", "root")
    stack, links, at = [root], 0, 0
    hidden = 0  # depth inside raw elements that the pattern doesn't swallow

    def text(raw: str) -> None:
        if raw and not hidden:
            stack[-1].parts.append((html.unescape(raw), links > 0))

    page = page or ""
    for m in MARKUP.finditer(page):
        text(page[at : m.start()])
        at = m.end()
        name = m[3]
        if name is None:
            if m[0].startswith("<![CDATA["):
                text(m[0][9:].removesuffix("]]>"))
            continue
        name, closing = name.lower(), bool(m[2])
        if name in RAW:
            hidden = max(0, hidden - 1) if closing else hidden + (not m[0].endswith("/>"))
        elif hidden:
            continue
        elif name == "br":
            text("\n")
        elif name in INLINE:
            links = max(0, links + (-1 if closing else 1)) if name == "a" else links
        elif name in VOID:
            if name == "hr":
                stack[-1].parts.append(Element("hr", "hr"))
        elif closing:
            k = next((k for k in range(len(stack) - 1, 0, -1) if stack[k].tag == name), 0)
            if k:
                del stack[k:]
                links = 0
        else:
            if name in CLOSES_P and stack[-1].tag == "p":
                stack.pop()
            if name in SAME_CLOSES:
                k = len(stack) - 1
                while k and stack[k].tag not in NESTS.get(name, ()) and stack[k].tag not in SAME_CLOSES[name]:
                    k -= 1
                while k and stack[k].tag in SAME_CLOSES[name]:
                    del stack[k:]
                    k -= 1
            links = 0
            words = sorted({w for _, a, b, c in NAMED.findall(m[4] or "") for w in (a or b or c).lower().split()})
            own = Element(name, ".".join([name, *(re.sub(r"\d+", "0", w) for w in words)]))
            if len(stack) > DEEPEST:
                stack.pop()
            stack[-1].parts.append(own)
            if (name == "p" or name in HEADINGS) and stack[-1].sign in ("div", "section"):
                stack[-1].sign += ".:p"  # nameless elements are told apart by whether they hold paragraphs
            if not m[0].endswith("/>") or name not in VOID:
                stack.append(own)
    text(page[at:] if not page[at:].startswith("<") or not re.match(r"</?[a-zA-Z!]", page[at:]) else "")
    return root


# A wrapper is [kind, sign, pages, chars, link chars, constant, parts]; kinds: "e" element, "t" text slot, "+" one or more of its
# parts in a row. `pages` under the parent's means optional. The constant of a slot is a digest of the text that all pages have
# there, or None; that of a page's root is a list of digests of different pages, PAGES at most.


def digest(words: str) -> str:
    return hashlib.blake2b(words.encode(), digest_size=9).hexdigest()


def runs(e: Element) -> Iterator[Element | list[tuple[str, bool]]]:
    """An element's parts: elements, and the texts between them as lists of pieces."""
    held: list[tuple[str, bool]] = []
    for p in e.parts:
        if isinstance(p, Element):
            if held:
                yield held
                held = []
            yield p
        else:
            held.append(p)
    if held:
        yield held


def wrapper_of(e: Element) -> list:
    parts, chars, linked = [], 0, 0
    for p in runs(e):
        if isinstance(p, Element):
            w = wrapper_of(p)
            chars, linked = chars + w[3], linked + w[4]
            parts.append(w)
        elif words := " ".join("".join(t for t, _ in p).split()):
            n, links = (sum(len(x) for t, on in p if on or every for x in t.split()) for every in (True, False))
            chars, linked = chars + n, linked + links
            parts.append(["t", "#", 1, n, links, digest(words), []])
    own = ["e", e.sign, 1, chars, linked, None, squash(parts)]
    if e.tag == "root":
        own[5] = [digest(json.dumps(parts))]
    return own


def key(w: list) -> str:
    return w[1] if w[0] != "+" else "+" + "|".join(key(p) for p in w[6])


def squash(parts: list[list]) -> list[list]:
    """Runs of one to three parts that repeat become one repeated group, its members aligned with each other."""
    for period in (1, 2, 3):
        out: list[list] = []
        i = 0
        while i < len(parts):
            group = parts[i : i + period]
            names = [key(p) for p in group]
            j = i + period
            while len(group) == period and names != ["#"] * period and [key(p) for p in parts[j : j + period]] == names:
                group = [merged(a, b, within=True) for a, b in zip(group, parts[j : j + period], strict=True)]
                j += period
            if j > i + period:
                if period == 1 and group[0][0] == "+":
                    out.append(group[0])
                else:
                    out.append(["+", "", 1, sum(p[3] for p in group), sum(p[4] for p in group), None, group])
                i = j
            else:
                out.append(parts[i])
                i += 1
        parts = out
    return parts


def merged(a: list, b: list, within: bool = False) -> list:
    """The wrapper of what a or b stand for; a and b have one key. Different texts become a slot."""
    constant = sorted({*a[5], *b[5]})[:PAGES] if isinstance(a[5], list) else a[5] if a[5] == b[5] else None
    return [a[0], a[1], a[2] if within else a[2] + b[2], a[3] + b[3], a[4] + b[4], constant, aligned(a[6], b[6], within)]


def aligned(a: list[list], b: list[list], within: bool = False) -> list[list]:
    """Parts in order: those that both have, by a longest common subsequence, merged; others stay, as optional ones.

    A repeated group on one side meets single occurrences of its members on the other as one more round."""
    a, b = fold(a, b), fold(b, a)
    ka, kb = [key(x) for x in a], [key(x) for x in b]
    start = 0
    while start < min(len(a), len(b)) and ka[start] == kb[start]:
        start += 1
    end = 0
    while end < min(len(a), len(b)) - start and ka[-1 - end] == kb[-1 - end]:
        end += 1
    ma, mb = ka[start : len(a) - end], kb[start : len(b) - end]
    out = [merged(x, y, within) for x, y in zip(a[:start], b[:start], strict=True)]
    i = j = 0
    for x, y in [*common(ma, mb), (len(ma), len(mb))]:
        out += a[start + i : start + x] + b[start + j : start + y]
        if x < len(ma):
            out.append(merged(a[start + x], b[start + y], within))
        i, j = x + 1, y + 1
    return out + [merged(x, y, within) for x, y in zip(a[len(a) - end :], b[len(b) - end :], strict=True)]


def common(a: list[str], b: list[str]) -> list[tuple[int, int]]:
    """Places of a longest common subsequence; on long sides, of the one that taking each next match gives."""
    out: list[tuple[int, int]] = []
    if len(a) * len(b) > CELLS:
        places: dict[str, list[int]] = {}
        for k, x in enumerate(b):
            places.setdefault(x, []).append(k)
        at = 0
        for i, x in enumerate(a):
            own = places.get(x, [])
            k = bisect.bisect_left(own, at)
            if k < len(own):
                out.append((i, own[k]))
                at = own[k] + 1
        return out
    best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i in range(len(a) - 1, -1, -1):
        for j in range(len(b) - 1, -1, -1):
            best[i][j] = best[i + 1][j + 1] + 1 if a[i] == b[j] else max(best[i + 1][j], best[i][j + 1])
    i = j = 0
    while i < len(a) and j < len(b):
        if a[i] == b[j]:
            out.append((i, j))
            i, j = i + 1, j + 1
        elif best[i + 1][j] >= best[i][j + 1]:
            i += 1
        else:
            j += 1
    return out


def fold(own: list[list], other: list[list]) -> list[list]:
    """own with single parts that `other` repeats as groups of one round."""
    groups = {tuple(key(p) for p in w[6]) for w in other if w[0] == "+"}
    if not groups:
        return own
    out, i = [], 0
    while i < len(own):
        n = next((len(g) for g in groups if tuple(key(p) for p in own[i : i + len(g)]) == g), 0)
        if n:
            part = own[i : i + n]
            out.append(["+", "", max(p[2] for p in part), sum(p[3] for p in part), sum(p[4] for p in part), None, part])
        else:
            out.append(own[i])
        i += max(n, 1)
    return out


def by_sign(w: list) -> dict[str, list[list]]:
    """Element parts and text slots of a wrapper node by sign, through repeated groups."""
    found: dict[str, list[list]] = {}
    for p in w[6]:
        if p[0] == "+":
            for sign, nodes in by_sign(p).items():
                found.setdefault(sign, []).extend(nodes)
        else:
            found.setdefault(p[1], []).append(p)
    return found


def boilerplate(sign: str, inside: bool) -> bool:
    tag, _, rest = sign.partition(".")
    return tag in BOILER or (tag == "header" and not inside) or bool(rest and tag not in ("body", "html", "article", "main") and HINTS.search(rest.replace(".", " ")))


def roots(w: list, path: tuple[str, ...] = ()) -> list[tuple[tuple[str, ...], int]]:
    """Paths of outermost article or main elements outside boilerplate, with their letters outside links."""
    out: list[tuple[tuple[str, ...], int]] = []
    for sign, nodes in by_sign(w).items():
        if sign == "#" or boilerplate(sign, False):
            continue
        here = (*path, sign)
        if sign.split(".")[0] in ("article", "main") or ".main" in sign and "content" in sign:
            out.append((here, sum(n[3] - n[4] for n in nodes)))
        else:
            for n in nodes:
                out += roots(n, here)
    return out


def compound(w: list) -> bool:
    """Whether an element holds several texts of its own but no heading, as a reader's comment does: who, when and what."""
    return w[0] == "e" and w[1].split(".")[0] not in ("p", "ul", "ol", "dl", "table", "tr", "pre", "blockquote") and not headed(w) and sum(p[3] > 0 for p in w[6]) > 1


def headed(w: list) -> bool:
    return w[1].split(".")[0] in HEADINGS or any(headed(p) for p in w[6])


def letters(w: list, pages: int) -> float:
    """Letters that may be a main text's: outside links, not the template's, and few of those in rows of compound elements."""
    if w[0] == "t":
        return 0 if pages and w[5] is not None and w[2] >= pages else w[3] - w[4]
    if w[0] == "e" and boilerplate(w[1], False):
        return 0
    return sum(letters(p, pages) for p in w[6]) * (0.25 if w[0] == "+" and all(map(compound, w[6])) else 1)


class Guide:
    """What a host's wrapper says of its pages: where the main text is, what is template, and rows to leave out."""

    def __init__(self, w: list):
        self.root = w
        self.pages = w[2] if len(w[5]) >= PAGES else 0  # 0: too few different pages to know their template
        self.rows: set[tuple[str, ...]] = set()
        found = [p for p, n in roots(w) if n]
        self.marked = bool(found)
        self.paths = sorted(set(found)) if found else [self.densest(w)]
        if not found:
            self.leave_rows(w)

    def densest(self, w: list) -> tuple[str, ...]:
        """The smallest element with most of the letters."""
        path: tuple[str, ...] = ()
        nodes = [w]
        while True:
            parts: dict[str, list[list]] = {}
            weight: dict[str, float] = {}
            total = 0.0
            for n in nodes:
                for p in n[6]:
                    size = letters(p, self.pages)
                    total += size
                    for sign, more in by_sign(["", "", 0, 0, 0, None, [p]]).items():
                        if sign != "#" and not boilerplate(sign, False):
                            parts.setdefault(sign, []).extend(more)
                            weight[sign] = weight.get(sign, 0.0) + size / max(len(p[6]) if p[0] == "+" else 1, 1)
            top = max(weight, key=lambda s: (weight[s], s), default=None)
            single = top is not None and top.split(".")[0] not in ("p", "li", "tr", "td", "table", "ul", "ol", *HEADINGS)
            if not single or weight[top] < 0.6 * max(total, 1):
                return path
            path, nodes = (*path, top), parts[top]

    def leave_rows(self, w: list) -> None:
        """Rows of compound elements stay out, as comments do, where paragraphs stand beside them."""
        rows: set[tuple[str, ...]] = set()
        beside = 0.0

        def look(n: list, path: tuple[str, ...]) -> None:
            nonlocal beside
            for p in n[6]:
                inner = p[6] if p[0] == "+" else [p]
                if p[0] == "+" and all(map(compound, inner)):
                    rows.update((*path, x[1]) for x in inner)
                elif p[0] == "+":
                    look(p, path)
                elif p[0] == "e" and not boilerplate(p[1], False):
                    if p[1].split(".")[0] == "p":
                        beside += letters(p, self.pages)
                    look(p, (*path, p[1]))

        look(w, ())
        if beside >= 20 * w[2]:
            self.rows = rows


def infer(pages: DataFrame) -> DataFrame:
    """host, wrapper of all pages(url, html): each task folds its pages into one wrapper for each host, then wrappers
    are aligned with each other, in two steps so that a host's parts don't meet in one task at once."""

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        held: dict[str, list] = {}
        for batch in batches:
            for url, page in zip(batch["url"].to_pylist(), batch["html"].to_pylist(), strict=True):
                host, w = host_path(url)[0], wrapper_of(parse(page))
                held[host] = merged(held[host], w) if host in held else w
        yield pa.RecordBatch.from_arrays([pa.array(held, pa.string()), pa.array([part] * len(held), pa.int32()), pa.array([json.dumps(w) for w in held.values()], pa.string())], ["host", "part", "wrapper"])

    def fold_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[str, int], list] = {}
        for batch in batches:
            for host, part, raw in zip(*(batch[k].to_pylist() for k in range(3)), strict=True):
                w = json.loads(raw)
                held[host, part] = merged(held[host, part], w) if (host, part) in held else w
        yield pa.RecordBatch.from_arrays([pa.array([h for h, _ in held], pa.string()), pa.array([p for _, p in held], pa.int32()), pa.array([json.dumps(w) for w in held.values()], pa.string())], ["host", "part", "wrapper"])

    kind = "host string, part int, wrapper string"
    # wrappers are folded in the order of their texts, whatever order they come in
    order = ["host", "part", "wrapper"]
    first = pages.select("url", "html").mapInArrow(released(own), kind)
    half = first.withColumn("part", F.col("part") % 32).repartition("host", "part").sortWithinPartitions(*order).mapInArrow(released(fold_up), kind)
    return half.withColumn("part", F.lit(0)).repartition("host").sortWithinPartitions(*order).mapInArrow(released(fold_up), kind).select("host", "wrapper")


def main_text(page: str | None, guide: Guide) -> str:
    """Blocks of the page at the guide's main paths, in page order, without the template's texts."""
    blocks: list[str] = []

    def walk(e: Element, path: tuple[str, ...], nodes: list[list], inside: bool) -> None:
        known: dict[str, list[list]] = {}
        for n in nodes:
            for sign, more in by_sign(n).items():
                known.setdefault(sign, []).extend(more)
        slots = known.get("#", [])
        template = {s[5] for s in slots if guide.pages and s[5] is not None and s[2] >= guide.pages}
        # outside marked articles, mere links are left out
        links = not guide.marked and slots and all(s[4] > s[3] / 2 for s in slots)
        for p in runs(e):
            if isinstance(p, Element):
                here = (*path, p.sign)
                if not boilerplate(p.sign, inside) and here not in guide.rows:
                    walk(p, here, known.get(p.sign, []), inside or here in guide.paths)
            elif inside and not links and e.tag != "header" and (words := " ".join("".join(t for t, _ in p).split())) and not (template and digest(words) in template):
                blocks.append(words)

    walk(parse(page), (), [guide.root], () in guide.paths)
    return "\n".join(blocks)


#: Wrappers that are broadcast at most, in bytes; beyond it pages and wrappers are joined by host.
MOST_SENT = 64 << 20


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for each row of pages(page_id, url, html).

    A host's wrapper says where its pages have their main text, and which texts are the template's: slots that hold the
    same text on every page, if the host has PAGES different pages or more. Kinds of elements and their names decide
    what alignment leaves open. Null html is empty; rows without a host share one wrapper; repeated rows give the same
    text; an empty table gives no rows; other columns play no part."""
    wrappers = stored(infer(pages), "wrappers")
    small = (wrappers.agg(F.sum(F.octet_length("wrapper"))).first()[0] or 0) <= MOST_SENT

    def run(rows: Iterator[pa.RecordBatch], wrapper_for) -> Iterator[pa.RecordBatch]:
        for batch in rows:
            texts = []
            hosts = [host_path(u)[0] for u in batch["url"].to_pylist()]
            given = batch["wrapper"].to_pylist() if "wrapper" in batch.schema.names else hosts
            for w, page in zip(given, batch["html"].to_pylist(), strict=True):
                texts.append(main_text(page, wrapper_for(w)))
            yield pa.RecordBatch.from_arrays([batch["page_id"], batch["url"], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    kind = "page_id long, url string, text string, n_chars long"
    rows = pages.select(F.col("page_id").cast("long"), "url", "html")
    if small:
        sent = pages.sparkSession.sparkContext.broadcast({r["host"]: r["wrapper"] for r in wrappers.collect()})

        def by_host(batches):
            ready: dict[str, Guide] = {}

            def of(host: str) -> Guide:
                if host not in ready:
                    ready[host] = Guide(json.loads(sent.value[host]))
                return ready[host]

            return run(batches, of)

        return rows.mapInArrow(released(by_host), kind)

    def by_row(batches):
        last: dict[str, Guide] = {}

        def of(raw: str) -> Guide:
            if raw not in last:
                last.clear()
                last[raw] = Guide(json.loads(raw))
            return last[raw]

        return run(batches, of)

    host = F.when(F.instr("url", "://") > 0, F.translate(F.substring_index(F.substring_index(F.substring_index(F.regexp_replace("url", r"(?s)^.*?://", ""), "/", 1), "?", 1), "#", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")).otherwise(F.lit(""))
    return rows.withColumn("host", F.coalesce(host, F.lit(""))).join(wrappers, "host").select("page_id", "url", "html", "wrapper").mapInArrow(released(by_row), kind)
