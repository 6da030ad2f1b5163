"""Main-text extraction with wrappers: union-free regular expressions inferred from the pages of a host.

A page is a stream of tags and texts, read as a tree with the usual implied end tags. Its wrapper is that tree with
neighbouring repeats folded into repeated groups. Two wrappers of a host are aligned child by child: what both have is
merged, what one lacks becomes optional, differing texts become a slot, and one text on all pages stays a constant of
the template where most of the host's different pages have it. Tasks merge their pages' wrappers host by host before any
shuffle; the partial wrappers of a host meet in two steps, so a host with a third of all pages has no large group. A
wrapper's size follows the template, not the pages.

From a host's wrapper come the region that holds the article and the constant texts of the template outside and inside
it. The region is marked as such (article, main, role=main or itemprop=articleBody) or, where the template has no mark,
the smallest element that holds nearly all of the host's varying text: slots and repeated groups against constants.
Every whole page is then cut to its article, without constants and without navigation, headers, footers, asides, forms,
adverts, notices, comments and code.

Defined cases: a null or empty html gives an empty text; a null url belongs to a host of its own, the empty name; a
cut-off page ends all open elements and loses a tag that was cut; elements nested beyond a hundred levels are told apart
no further by the wrapper, which changes no text of theirs; a page without an article region gives its body
without what is left out and without constants; constants stay where a page has nothing else; copies count as one page;
repeated rows agree; extra columns do not matter.
"""

from __future__ import annotations

import html as entities
import json
import re
from bisect import bisect_left
from collections import Counter
from operator import add

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._base import written

#: Different pages of a host that must share a text, besides being most of its pages, before it counts as the template's, and bytes of host decisions to broadcast.
SUPPORT, BROADCAST_BYTES = 3, 32 << 20
#: Element names by role in HTML. Fixed values.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe xmp noembed noframes".split())
LEFT_OUT = frozenset("nav header footer aside form script style noscript template iframe svg button select option textarea dialog menu head title object canvas audio video label fieldset".split())
BLOCKS = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul caption".split())
MAIN = frozenset(("article", "main"))
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Words in class, id and role that mark what is not the article. Fixed values.
MARKS = "ad ads advert adverts advertisement advertising sponsor sponsored sponsors promo promos promotion banner banners nav navbar navigation menu menus breadcrumb breadcrumbs sidebar sidebars aside footer header masthead topbar toolbar cookie cookies consent gdpr notice notices notification notifications alert popup modal overlay newsletter subscribe subscription signup login share sharing social related recommended comment comments disqus reply replies respond widget widgets pagination pager search complementary contentinfo skip copyright hidden"
_MARKS = frozenset(MARKS.split())
#: One token from its start. Repetitions never give back what they took, so a token takes time in its length.
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>|[^<]++|<(?![a-zA-Z/!?])|<[^<]*+\Z|<", re.S)
#: The same with tags that end at the first >, for pages on which quotes were left open more than BROKEN times.
_PLAIN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/<>]*+)([^<>]*+)>|[^<]++|<(?![a-zA-Z/!?])|<[^<]*+\Z|<", re.S)
BROKEN = 16
_ATTR = re.compile(r"\b(class|id|role|itemprop|hidden|aria-hidden)\b(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I)
_WORD = re.compile(r"[a-z]+")
#: Closed by the start of a block, or of one of these. Fixed values.
_ENDS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}


class Node:
    __slots__ = ("tag", "sig", "out", "main", "children")

    def __init__(self, tag: str, attrs: str = ""):
        words: list[str] = []
        self.main = tag in MAIN
        if attrs:
            for name, *values in _ATTR.findall(attrs):
                value = next(filter(None, values), "").lower()
                if name.lower() in ("hidden",) or name.lower() == "aria-hidden" and value == "true":
                    words.append("hidden")
                elif name.lower() == "role" and value == "main" or name.lower() == "itemprop" and value == "articlebody":
                    self.main = True
                elif name.lower() != "itemprop":
                    words += _WORD.findall(value)
        self.tag = tag
        self.sig = tag + "@" * (self.main and tag not in MAIN) + ("." + ".".join(words[:6]) if words else "")
        self.out = tag in LEFT_OUT or not _MARKS.isdisjoint(words) and tag not in ("html", "body", "article", "main")
        self.children: list = []


def parse(page: str) -> Node:
    """The page as a tree; children are Nodes and raw texts."""
    root = Node("#root")
    stack = [root]
    opened = Counter()  # names of open elements
    at, end, broken = 0, len(page), 0
    scan = _TOKEN.match

    def close(k: int) -> None:
        opened.subtract(x.tag for x in stack[k:])
        del stack[k:]

    while at < end and (m := scan(page, at)):
        at = m.end()
        text = m[0]
        if text[0] != "<" or text == "<":
            if text == "<" and at < end and page[at].isalpha():  # a tag that did not close
                broken += 1
                if broken > BROKEN:
                    scan = _PLAIN.match
            stack[-1].children.append(text)
            continue
        name = m[2]
        if name is None:
            continue
        name = name.lower()
        if m[1]:
            if opened[name] > 0:
                for k in range(len(stack) - 1, 0, -1):
                    if stack[k].tag == name:
                        close(k)
                        break
            continue
        if name in BLOCKS and opened["p"] > 0:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == "p":
                    close(k)
                    break
                if stack[k].tag in BLOCKS or stack[k].tag == "button":
                    break
        if (closes := _ENDS.get(name)) is not None and any(opened[x] > 0 for x in closes):
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag in closes:
                    close(k)
                    break
                if stack[k].tag in ("ul", "ol", "dl", "table", "select"):
                    break
        node = Node(name, m[3])
        stack[-1].children.append(node)
        if name in RAW:
            ended = re.compile(rf"</{re.escape(name)}(?=[\s/>]|\Z)[^>]*(?:>|\Z)", re.I).search(page, at)
            if name not in ("script", "style"):
                node.children.append(page[at : ended.start() if ended else end])
            at = ended.end() if ended else end
        elif name not in VOID and not m[3].rstrip().endswith("/"):
            stack.append(node)
            opened[name] += 1
    return root


def clean(text: str) -> str:
    return " ".join(entities.unescape(text).split())


# ---------------------------------------------------------------- wrappers
# A wrapper element is [signature, optional, repeated, pages, children]; a text is [None, optional, constant or 0, pages,
# marks of the texts that all these pages have here, characters], more than one text where elements of a page are folded.


def _mark(text: str) -> int:
    return xxhash.xxh3_64_intdigest(text) >> 1 or 1


#: Levels of a wrapper; what is nested deeper stands side by side in the last one.
LEVELS = 100


def template(node: Node, pages: float = 1, level: int = LEVELS) -> list:
    """The wrapper of one page below ``node``; a page with copies counts as a part of a page."""
    children: list = []
    left = node.children[::-1]
    while left:
        x = left.pop()
        if not isinstance(x, Node):
            if words := clean(x):
                children.append([None, 0, _mark(words), pages, [_mark(words)], len(words) * pages])
        elif x.tag not in ("script", "style", "br", "meta", "link"):
            if level:
                children.append(template(x, pages, level - 1))
            else:
                left += x.children[::-1]
    return [node.sig, 0, 0, pages, fold(children)]


def fold(children: list) -> list:
    """Neighbours with one signature become a repeated element, neighbouring equal sequences a repeated group; all are of one page."""
    out: list = []
    for x in children:
        if out and x[0] is not None and out[-1][0] == x[0]:
            out[-1] = merge(out[-1], x, max)
            out[-1][2] = 1
        elif out and x[0] is None and out[-1][0] is None:
            out[-1] = merge(out[-1], x, max)
            out[-1][2] = 0
        else:
            out.append(x)
    for width in (2, 3, 4):
        done: list = []
        for x in out:
            done.append(x)
            a, b = done[-2 * width : -width], done[-width:]
            if len(a) == width and all(x[0] == y[0] for x, y in zip(a, b)) and any(x[0] for x in a):
                own = [merge(x, y, max) for x, y in zip(a, b)]
                for x in own:
                    x[2] = 1 if x[0] is not None else 0
                done[-2 * width :] = own
        out = done
    return out


def merge(a: list, b: list, count=add) -> list:
    """The least general wrapper of both; they have one signature. Pages are added up, or are the same with ``max``."""
    pages = count(a[3], b[3])
    if a[0] is None:
        both = set(a[4]).union(b[4]) if count is max else set(a[4]).intersection(b[4])
        return [None, a[1] | b[1], a[2] if a[2] == b[2] else 0, pages, sorted(both), a[5] + b[5]]
    return [a[0], a[1] | b[1], a[2] | b[2], pages, _aligned(a[4], b[4], count)]


#: Places of two sequences that are aligned by a full table; longer ones are cut at anchors first.
TABLE = 10_000


def matches(a: list, b: list) -> list[tuple[int, int]]:
    """Increasing pairs of places with equal entries: a longest common subsequence of short sequences.

    Equal ends are matched at once. Longer sequences are cut at entries that occur once in both, as many as keep their
    order, and each part is matched on its own; without such entries every entry takes its next partner, in one pass.
    """
    out: list[tuple[int, int]] = []
    left = [(0, len(a), 0, len(b))]
    while left:
        i, n, j, m = left.pop()
        while i < n and j < m and a[i] == b[j]:
            out.append((i, j))
            i, j = i + 1, j + 1
        while i < n and j < m and a[n - 1] == b[m - 1]:
            n, m = n - 1, m - 1
            out.append((n, m))
        if i == n or j == m:
            continue
        if (n - i) * (m - j) <= TABLE:
            best = [[0] * (m - j + 1) for _ in range(n - i + 1)]
            for x in range(n - i - 1, -1, -1):
                for y in range(m - j - 1, -1, -1):
                    best[x][y] = best[x + 1][y + 1] + 1 if a[i + x] == b[j + y] else max(best[x + 1][y], best[x][y + 1])
            x = y = 0
            while x < n - i and y < m - j:
                if a[i + x] == b[j + y]:
                    out.append((i + x, j + y))
                    x, y = x + 1, y + 1
                elif best[x + 1][y] >= best[x][y + 1]:
                    x += 1
                else:
                    y += 1
            continue
        in_a, in_b = Counter(a[i:n]), Counter(b[j:m])
        at = {v: y for y, v in enumerate(b[j:m], j) if in_b[v] == 1}
        rising = _rising([(x, at[a[x]]) for x in range(i, n) if in_a[a[x]] == 1 and a[x] in at])
        if rising:
            for (x0, y0), (x1, y1) in zip([(i - 1, j - 1), *rising], [*rising, (n, m)]):
                left.append((x0 + 1, x1, y0 + 1, y1))
            out += rising
            continue
        places: dict = {}
        for y in range(m - 1, j - 1, -1):
            places.setdefault(b[y], []).append(y)
        y = j
        for x in range(i, n):
            own = places.get(a[x], [])
            while own and own[-1] < y:
                own.pop()
            # a partner far ahead would leave too much of b behind
            if own and own[-1] - y <= x - i + 64:
                out.append((x, own[-1]))
                y = own.pop() + 1
    return sorted(out)


def _rising(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The longest run of pairs, in order, whose second places rise."""
    ends: list[int] = []
    tails: list[int] = []
    before = [-1] * len(pairs)
    for k, (_, y) in enumerate(pairs):
        at = bisect_left(ends, y)
        before[k] = tails[at - 1] if at else -1
        ends[at : at + 1], tails[at : at + 1] = [y], [k]
    out, k = [], tails[-1] if tails else -1
    while k >= 0:
        out.append(pairs[k])
        k = before[k]
    return out[::-1]


def _aligned(a: list, b: list, count) -> list:
    if [x[0] for x in a] == [x[0] for x in b]:
        return [merge(x, y, count) for x, y in zip(a, b)]
    out, i, j = [], 0, 0
    for x, y in [*matches([v[0] for v in a], [v[0] for v in b]), (len(a), len(b))]:
        out += [[v[0], 1, *v[2:]] for v in a[i:x]] + [[v[0], 1, *v[2:]] for v in b[j:y]]
        if x < len(a):
            out.append(merge(a[x], b[y], count))
        i, j = x + 1, y + 1
    return out


def expression(wrapper: list) -> str:
    """The wrapper as a union-free regular expression, for people."""
    if wrapper[0] is None:
        body = "#text" if not wrapper[2] else f"'{wrapper[2]:x}'"
    else:
        body = f"<{wrapper[0]}>{' '.join(map(expression, wrapper[4]))}</>"
    return f"({body})+" if wrapper[0] is not None and wrapper[2] else f"({body})?" if wrapper[1] else body


#: Share of a host's varying text that an unmarked region holds.
MOST = 0.85


def decisions(wrapper: list) -> tuple[bool, list[int], list[int], list[str]]:
    """Whether the host's template marks an article region, the constant texts outside and inside it, and else the path of the unmarked region."""
    constants: tuple[set, set] = set(), set()
    region = False
    # copies count as parts of a page, so sums may be off by a little
    enough = max(SUPPORT - 1e-6, wrapper[3] / 2 + 1e-6)
    left = [(wrapper, False)]
    while left:
        w, inside = left.pop()
        if w[0] is None:
            if w[3] >= enough:
                constants[inside].update(w[4])
            continue
        if (tag := w[0].split(".")[0]) in MAIN or tag.endswith("@"):
            region = inside = True
        left += [(x, inside) for x in w[4]]
    return region, sorted(constants[0]), sorted(constants[1]), [] if region else _path(wrapper, enough)


def _varying(w: list, enough: float) -> float:
    """Characters of the texts below an element that are not constants of the template."""
    if w[0] is None:
        return 0.0 if w[3] >= enough and w[4] else w[5]
    if w[0].split(".")[0] in LEFT_OUT:
        return 0.0
    return sum(_varying(x, enough) for x in w[4])


def _path(wrapper: list, enough: float) -> list[str]:
    """Signatures from the root down to the smallest element, on most pages and not repeated, with most of the varying text."""
    out: list[str] = []
    whole = _varying(wrapper, enough)
    while whole:
        here = [x for x in wrapper[4] if x[0] is not None and not x[2] and x[3] >= enough and _varying(x, enough) >= MOST * whole]
        if not here or sum(x[0] == here[0][0] for x in wrapper[4]) > 1:
            break
        wrapper = here[0]
        out.append(wrapper[0])
    return out


# ---------------------------------------------------------------- extraction


def blocks(node: Node, constants: frozenset | set = frozenset()) -> list[str]:
    """Texts of the blocks below a node, in page order, without what is left out."""
    out: list[str] = []
    now: list[str] = []

    def flush() -> None:
        if now:
            words = clean("".join(now))
            if words and not (constants and all(_mark(t) in constants for t in map(clean, now) if t)):
                out.append(words)
            now.clear()

    # what is still to come: nodes with the node that holds them, texts, and None where a block ends
    left: list = [(c, node) for c in reversed(node.children)]
    while left:
        item = left.pop()
        if item is None:
            flush()
            continue
        c, x = item
        if not isinstance(c, Node):
            now.append(c)
        elif c.out:
            if c.tag == "header" and c.sig == "header" and x.main:
                flush()
                for h in reversed(c.children):
                    if isinstance(h, Node) and h.tag in HEADINGS:
                        left += [None, *((y, h) for y in reversed(h.children))]
            elif c.tag in BLOCKS:
                flush()
        elif c.tag == "br":
            now.append(" ")
        else:
            if c.tag in BLOCKS:
                flush()
                left.append(None)
            left += [(y, c) for y in reversed(c.children)]
    flush()
    return out


def regions(node: Node) -> list[Node]:
    """The outermost article regions that are not left out; an article inside main wins over main."""
    out: list[Node] = []
    left: list = [*reversed(node.children)]
    while left:
        c = left.pop()
        if isinstance(c, tuple):  # the end of a main element: it stands for itself if nothing inside did
            if len(out) == c[1]:
                out.append(c[0])
        elif isinstance(c, Node) and not c.out:
            if c.main and c.tag != "main":
                out.append(c)
            else:
                if c.main:
                    left.append((c, len(out)))
                left += reversed(c.children)
    return out


def _follow(root: Node, path: list[str]) -> Node | None:
    for sig in path:
        root = next((x for x in root.children if isinstance(x, Node) and x.sig == sig), None)
        if root is None:
            return None
    return root


def extract(page: str, region: bool = True, constants: frozenset = frozenset(), inside: frozenset = frozenset(), path: tuple | list = ()) -> str:
    """The article of a page without the host's constants; where nothing else is there, they stay."""
    if not page:
        return ""
    root = parse(page)
    if found := regions(root) if region else []:
        texts = [t for r in found for t in blocks(r, inside)] or [t for r in found for t in blocks(r)]
        if texts:
            return "\n\n".join(texts)
    if path and (part := _follow(root, path)) and (texts := blocks(part, constants)):
        return "\n\n".join(texts)
    return "\n\n".join(blocks(root, constants) or blocks(root))


def _host(url):
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]*)", 1)), F.lit(""))


def wrappers(pages: DataFrame) -> DataFrame:
    """(host, wrapper) with one wrapper (JSON) for every host of pages (url, html); copies on a host count as one page in all."""
    pages = pages.select(_host(F.col("url")).alias("host"), "html").withColumn("content", F.xxhash64("host", F.regexp_replace("html", r"<[^>]*>", " ")))
    copies = written(pages.where("html <> ''").groupBy("content").agg(F.count("*").alias("copies")).where("copies > 1"), "copies")
    if copies.count() * 16 <= BROADCAST_BYTES:
        copies = F.broadcast(copies)
    pages = pages.join(copies, "content", "left").select("host", "html", F.coalesce("copies", F.lit(1)).alias("copies"))

    def partial(batches):
        held: dict[str, list] = {}
        for batch in batches:
            for host, page, same in zip(batch["host"].to_pylist(), batch["html"].to_pylist(), batch["copies"].to_pylist()):
                if page:
                    own = template(parse(page), 1 / same if same > 1 else 1)
                    held[host] = merge(held[host], own) if host in held else own
            if len(held) > 20_000:
                yield rows(held)
                held = {}
        yield rows(held)

    def rows(held):
        return pa.RecordBatch.from_pydict({"host": list(held), "wrapper": [json.dumps(w) for w in held.values()]}, schema=pa.schema([("host", pa.string()), ("wrapper", pa.string())]))

    def met(pdf):
        total = None
        for w in sorted(pdf["wrapper"]):
            total = merge(total, json.loads(w)) if total else json.loads(w)
        return pdf.iloc[:1].assign(wrapper=json.dumps(total))

    some = pages.mapInArrow(partial, "host string, wrapper string").withColumn("part", F.abs(F.hash("wrapper") % 61))
    schema = some.schema
    return some.groupBy("host", "part").applyInPandas(met, schema).groupBy("host").applyInPandas(met, schema).select("host", "wrapper")


def _decided(batches):
    for batch in batches:
        region, constants, inside, path = zip(*(decisions(json.loads(w)) for w in batch["wrapper"].to_pylist())) if batch.num_rows else ((), (), (), ())
        numbers = pa.list_(pa.int64())
        yield pa.RecordBatch.from_arrays([batch["host"], pa.array(region, pa.bool_()), pa.array(constants, numbers), pa.array(inside, numbers), pa.array(path, pa.list_(pa.string()))], names=["host", "region", "constants", "inside", "path"])


def main_text(pages: DataFrame, keep: list[str]) -> DataFrame:
    """Columns ``keep`` of pages (url, html) with text and n_chars."""
    spark = pages.sparkSession
    hosts = written(wrappers(pages).mapInArrow(_decided, "host string, region boolean, constants array<long>, inside array<long>, path array<string>"), "wrappers")
    left = [c for c in keep if c not in ("text", "n_chars")]
    size = hosts.agg(F.sum(F.length("host") + 8 * F.size("constants") + 8 * F.size("inside") + F.length(F.concat_ws(" ", "path")) + 16)).first()[0] or 0
    schema = pages.select(*left).schema.add("text", "string").add("n_chars", "long")
    rows = pages.select(*[F.col(c).alias(f"_{i}") for i, c in enumerate(left)], _host(F.col("url")).alias("host"), "html")

    def cut(batch, known):
        texts = [extract(page or "", *known(i, host)) for i, (host, page) in enumerate(zip(batch["host"].to_pylist(), batch["html"].to_pylist()))]
        return pa.RecordBatch.from_arrays([batch[f"_{i}"] for i in range(len(left))] + [pa.array(texts, pa.string()), pa.array(list(map(len, texts)), pa.int64())], names=[*left, "text", "n_chars"])

    if size <= BROADCAST_BYTES:
        shared = spark.sparkContext.broadcast({r.host: (r.region, frozenset(r.constants), frozenset(r.inside), tuple(r.path)) for r in hosts.toLocalIterator()})

        def run(batches):
            for batch in batches:
                yield cut(batch, lambda i, host: shared.value.get(host, (True,)))

        return rows.mapInArrow(run, schema)

    def run_joined(batches):
        for batch in batches:
            region, constants, inside, path = (batch[c].to_pylist() for c in ("region", "constants", "inside", "path"))
            yield cut(batch, lambda i, host: (region[i] is not False, frozenset(constants[i] or ()), frozenset(inside[i] or ()), path[i] or ()))  # noqa: B023

    salts = 64
    dealt = rows.withColumn("salt", F.pmod(F.xxhash64("html"), F.lit(salts)))
    every = hosts.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return dealt.join(every, ["host", "salt"], "left").mapInArrow(run_joined, schema)
