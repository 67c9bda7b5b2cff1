"""Main text of web pages by wrapper induction.

Template is decided from all pages of a host: a text at a path is template if at least ``CONSTANT``
different stories, and most of those that show the path, have just this text there. The story of a page is its
longest text, so near copies of one page count once. A page loses a node only if its own text
equals the template's. For the content region a bounded number of
different pages (``SAMPLE``, the smallest hashes) of a host is parsed, and their trees are aligned by simple
tree matching; the content region is the narrowest subtree that carries all text that is neither template nor
beside the article, or an article or main element that holds at least ``MOST`` of it. The wrapper of a host (its
template texts and its content region) is then applied to every page of the host, whole pages always. Pages without
that region, or with less than ``MOST`` of their own text in it, are judged by the same rules on the page itself.

Element names and class words are of two kinds. Plain ones (navigation, advertising, forms, reader comments) mark text
beside the article wherever they stand. Unsure ones (a header, legal, tags, related) do so outside
an article or main element; inside one only the host's template, or a text that is mostly links, speaks against them. A page that
would be empty keeps its unsure parts.

Runs of siblings with the same tag and classes share one path, so a list of paragraphs is one slot. Paths are 64-bit
hashes and trees are walked without recursion: time is in proportion to the page, whatever its depth.
Null and empty pages give the empty text. A null or odd url counts as the host "". Repeated rows
get equal texts; columns of any other name are not read; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import html as entities
import json
import re
from bisect import bisect_left
from collections import defaultdict

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import short_batches, trimmed, written

SAMPLE = 12
CONSTANT = 3
MOST = 0.8
BROADCAST_BYTES = 32_000_000
HOT = 50_000
TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+'|[\"'])*+)>", re.S
)
ATTRIBUTE = re.compile(r"([a-zA-Z_:][-\w:.]*)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+)", re.S)
SPACE = re.compile(r"\s+")
# Element names of the markup language by their part in the text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 "
    "header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul caption".split()
)
NO_TEXT = frozenset(
    "head title script style noscript template nav footer aside form button select option input textarea label fieldset "
    "menu dialog iframe object svg canvas math audio video map noembed noframes datalist".split()
)
ENDS_P = BLOCK
CLOSES = {
    "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"},
    "option": {"option"}, "thead": {"tr", "td", "th"}, "tbody": {"thead", "tr", "td", "th"}, "tfoot": {"tbody", "tr", "td", "th"},
}
SCOPE = frozenset("ul ol dl table select body html div article section td th".split())
# Words of class, id and role attributes that mark parts beside the article.
BESIDE = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion nav navbar navigation menu menubar breadcrumb "
    "breadcrumbs footer sidebar cookie cookies consent gdpr popup modal newsletter subscribe subscription signup login "
    "share sharing social comment comments reply replies discussion disqus outbrain taboola pagination pager".split()
)
# Words that mark such parts outside an article, and may name a part of the text inside one.
UNSURE = frozenset(
    "banner header masthead aside rail widget notice alert overlay register form search related recommended recommendations more "
    "toolbar copyright legal disclaimer complementary contentinfo skip tags toc".split()
)
ARTICLE = ("article", "main")
PLAIN, MAYBE = 2, 1


class Node:
    """An element: ``key`` is the hash of its path, ``beside`` how surely it stands beside the article (inherited)."""

    __slots__ = ("name", "sign", "key", "kids", "parent", "beside", "article")

    def __init__(self, name, sign, parent, beside=0, article=False):
        self.name, self.sign, self.parent, self.kids = name, sign, parent, []
        self.beside, self.article = beside, article
        self.key = xxhash.xxh64_intdigest(sign, parent.key) if parent is not None else 0


def _names(attributes: str) -> tuple[str, set[str]]:
    """Signature suffix and the words of class, id and role."""
    if not attributes or "=" not in attributes:
        return "", set()
    got = {k.lower(): v.strip("\"'") for k, v in ATTRIBUTE.findall(attributes)}
    raw = [got.get("class", ""), got.get("id", ""), got.get("role", "")]
    words = set(re.split(r"[^a-z]+", " ".join(re.sub(r"([a-z])([A-Z])", r"\1 \2", x) for x in raw).lower())) - {""}
    kept = " ".join(sorted(x for x in got.get("class", "").lower().split() if not any(c.isdigit() for c in x)))
    return ("." + kept if kept else ""), words


def parse(page: str) -> Node:
    """Tree of a page; the kids of a node are nodes and strings (texts with references decoded)."""
    root = top = Node("#root", "", None)
    at, end = 0, len(page)
    opened: dict[str, int] = defaultdict(int)  # open elements by name

    def leave(node: Node) -> Node:
        """Closes all elements up to ``node``."""
        inner = top
        while inner is not node.parent:
            opened[inner.name] -= 1
            inner = inner.parent
        return node.parent

    while at < end:
        m = TOKEN.search(page, at)
        if m is None:
            top.kids.append(entities.unescape(page[at:]))
            break
        if m.start() > at:
            top.kids.append(entities.unescape(page[at : m.start()]))
        at = m.end()
        name = m[2]
        if name is None:
            if m[0].startswith("<![CDATA["):
                top.kids.append(m[0][9:].removesuffix("]]>"))
            continue
        name = name.lower()
        if m[1]:
            if opened[name]:
                node = top
                while node.name != name:
                    node = node.parent
                top = leave(node)
            continue
        if name in ENDS_P:
            while opened["p"]:
                node = top
                while node.name != "p":
                    node = node.parent
                top = leave(node)
        if name in CLOSES and any(opened[x] for x in CLOSES[name]):
            node = top
            while node is not root and node.name not in CLOSES[name] and node.name not in SCOPE - CLOSES[name]:
                node = node.parent
            while node is not root and node.name in CLOSES[name]:
                top = node = leave(node)
        suffix, words = _names(m[3])
        article = top.article or name in ARTICLE
        beside = top.beside
        if name in NO_TEXT or words & BESIDE and name not in ("html", "body", *ARTICLE):
            beside = PLAIN
        elif name == "header" or words & UNSURE and name not in ("html", "body", *ARTICLE):
            beside = max(beside, MAYBE)
        node = Node(name, name + suffix, top, beside, article)
        top.kids.append(node)
        if name in RAW:
            close = _raw_end(name).search(page, at)
            at = close.end() if close else end
        elif name not in VOID and not m[3].rstrip().endswith("/"):
            top = node
            opened[name] += 1
    _doubts(root)
    return root


@functools.cache
def _raw_end(name: str):
    return re.compile(rf"</{name}\s*>", re.I)


def _nodes(root: Node) -> list[Node]:
    """All nodes, parents before their kids, in page order."""
    out, stack = [], [root]
    while stack:
        node = stack.pop()
        out.append(node)
        stack += [k for k in reversed(node.kids) if not isinstance(k, str)]
    return out


def _doubts(root: Node) -> None:
    """Unsure parts inside an article: mostly links are beside it, others are text until the template says otherwise."""
    nodes = _nodes(root)
    if not any(n.beside == MAYBE and n.article for n in nodes):
        return
    size, linked = {}, {}
    for n in reversed(nodes):
        kids = [k for k in n.kids if not isinstance(k, str)]
        own = sum(len(k.strip()) for k in n.kids if isinstance(k, str))
        size[n] = own + sum(size[k] for k in kids)
        linked[n] = size[n] if n.name == "a" else sum(linked[k] for k in kids)
    for n in nodes:
        if n.article and n.beside == MAYBE and 2 * linked[n] > size[n]:
            n.beside = PLAIN
        elif n.article and n.beside == MAYBE:
            n.beside = PLAIN if n.parent.beside == PLAIN else 0


class Slot:
    """A path of the aligned trees: its children in order, and the texts seen on each sample page."""

    __slots__ = ("sign", "name", "key", "beside", "article", "kids", "texts")

    def __init__(self, node: Node):
        self.sign, self.name, self.key, self.beside, self.article = node.sign, node.name, node.key, node.beside, node.article
        self.kids: list[Slot] = []
        self.texts: dict[int, str] = {}


def shape(root: Node, page: int) -> Slot:
    """Tree of slots of one page: siblings of one signature are folded together."""
    top = Slot(root)
    slots = {top.key: top}
    stack = [root]
    while stack:
        node = stack.pop()
        slot = slots[node.key]
        text = SPACE.sub(" ", " ".join(k for k in node.kids if isinstance(k, str))).strip()
        if text:
            held = slot.texts.get(page)
            slot.texts[page] = text if held is None else f"{held}\n{text}"
        for kid in node.kids:
            if not isinstance(kid, str):
                if kid.key not in slots:
                    slots[kid.key] = Slot(kid)
                    slot.kids.append(slots[kid.key])
                elif kid.beside < slots[kid.key].beside:
                    slots[kid.key].beside = kid.beside
        stack += [k for k in reversed(node.kids) if not isinstance(k, str)]
    return top


def _slots(top: Slot) -> list[Slot]:
    """All slots, parents before their kids, in order."""
    out, stack = [], [top]
    while stack:
        slot = stack.pop()
        out.append(slot)
        stack += reversed(slot.kids)
    return out


def _chain(pairs: list[tuple[int, int, int]]) -> list[tuple[int, int]]:
    """Heaviest choice of ``(i, j, weight)``, sorted by i, in which j ascends too."""
    js = sorted({j for _, j, _ in pairs})
    best: list[tuple[int, int]] = [(0, -1)] * (len(js) + 1)  # Fenwick tree of maxima: (weight, last pair)
    back: list[int] = []
    top = (0, -1)
    for n, (_, j, w) in enumerate(pairs):
        at = k = bisect_left(js, j)
        held = (0, -1)
        while k > 0:
            held = max(held, best[k])
            k -= k & -k
        back.append(held[1])
        own = (held[0] + w, n)
        top = max(top, own)
        k = at + 1
        while k <= len(js):
            best[k] = max(best[k], own)
            k += k & -k
    out, n = [], top[1]
    while n >= 0:
        out.append(pairs[n][:2])
        n = back[n]
    return out[::-1]


def match(a: Slot, b: Slot) -> dict[int, list[tuple[int, int]]]:
    """Simple tree matching: by slot of ``b``, the order-keeping choice of children pairs that matches most nodes.

    Children of one slot have different signatures, so a child has at most one possible partner.
    """
    twins = {a.key: (a, b)} if a.sign == b.sign else {}
    order = list(twins.values())
    for x, y in order:  # grows while it is read: parents first
        by_sign = {k.sign: k for k in x.kids}
        order += [(by_sign[k.sign], k) for k in y.kids if k.sign in by_sign]
    size: dict[int, int] = {}
    out: dict[int, list[tuple[int, int]]] = {}
    for x, y in reversed(order):
        place = {k.sign: i for i, k in enumerate(x.kids)}
        pairs = sorted((place[k.sign], j, size[id(k)]) for j, k in enumerate(y.kids) if k.sign in place)
        out[id(y)] = _chain(pairs)
        weight = {j: w for _, j, w in pairs}
        size[id(y)] = 1 + sum(weight[j] for _, j in out[id(y)])
    return out


def merge(a: Slot, b: Slot) -> None:
    """Align ``b`` with ``a`` and lay it over; children without a partner are added in place."""
    matched = match(a, b)
    stack = [(a, b)]
    while stack:
        x, y = stack.pop()
        x.texts.update(y.texts)
        x.beside = min(x.beside, y.beside)
        partner = {j: x.kids[i] for i, j in matched.get(id(y), ())}
        after: dict[int, list[Slot]] = defaultdict(list)  # unmatched kids of y behind each kid of x
        last = -1
        for j, kid in enumerate(y.kids):
            if j in partner:
                last = id(partner[j])
                stack.append((partner[j], kid))
            else:
                after[last].append(kid)
        x.kids = after[-1] + [k for kid in x.kids for k in (kid, *after.get(id(kid), ()))]


def _mark(key: int, text: str) -> int:
    """Signed 64-bit hash of a text at a path."""
    return xxhash.xxh64_intdigest(text, key) - (1 << 63)


def marks(page: str) -> tuple[int, list[tuple[int, int]]]:
    """Story of a page, and ``(path, text at the path)`` as hashes for all texts that may be template."""
    held = [x for x in _slots(shape(parse(page), 0)) if x.texts]
    free = [x for x in held if not x.beside and x.name != "a"]
    story = max(((x.article, len(x.texts[0]), x.key, x.texts[0]) for x in free), default=(0, 0, 0, page))[3]
    found = [(x.key - (1 << 63), _mark(x.key, x.texts[0])) for x in held if x.beside != PLAIN and (not x.article or _doubtful(x))]
    return xxhash.xxh64_intdigest(story) - (1 << 63), found


def _doubtful(slot: Slot) -> bool:
    """A part of an article that its own signature puts in doubt."""
    return slot.name == "header" or bool(set(re.split(r"[^a-z]+", slot.sign.partition(".")[2])) & UNSURE)


def region(top: Slot, own, every: bool = False) -> int | None:
    """Key of the subtree that carries the text: an article or main element with ``MOST`` of the
    free text, or the narrowest block element that holds all of it.

    ``own(slot)`` is the free text of a slot; ``every`` counts unsure parts too.
    """
    order = _slots(top)
    mass: dict[int, int] = {}
    depth = {id(top): 0}
    for x in order:
        for k in x.kids:
            depth[id(k)] = depth[id(x)] + 1
    for x in reversed(order):
        sure = x.name != "a" and (x.beside == 0 or every and x.beside == MAYBE)
        mass[id(x)] = (own(x) if sure and x.texts else 0) + sum(mass[id(k)] for k in x.kids)
    total = mass[id(top)]
    if not total:
        return None if every else region(top, own, True)
    named = [x for x in order if x.name in ARTICLE and mass[id(x)] >= MOST * total]
    if named:
        return min(named, key=lambda x: (-mass[id(x)], depth[id(x)], x.key)).key
    # paragraphs are slots themselves: their parent is the narrowest region
    held = [x for x in order if mass[id(x)] == total and x.name in ("body", "div", "section", "td", "center", *ARTICLE)]
    return max(held, key=lambda x: (depth[id(x)], x.key)).key if held else None


def induce(pages: list[str], template: frozenset[int] = frozenset()) -> dict:
    """Wrapper of one host: its ``template`` marks and the ``region`` key of the content."""
    tree = None
    for k, page in enumerate(pages):
        one = shape(parse(page), k)
        if tree is None:
            tree = one
        else:
            merge(tree, one)
    own = lambda x: sum(len(t) for t in x.texts.values() if _mark(x.key, t) not in template)
    return {"template": sorted(template), "region": None if tree is None else region(tree, own)}


def extract(page: str | None, wrapper: dict | None) -> str:
    """Main text of one page under the wrapper of its host."""
    if not page:
        return ""
    root = parse(page)
    template = frozenset((wrapper or {}).get("template") or ())
    top = shape(root, 0)
    order = _slots(top)
    constant = {x.key for x in order if x.texts and (not x.article or _doubtful(x)) and _mark(x.key, x.texts[0]) in template}
    own = lambda x: 0 if x.key in constant else len(x.texts[0])
    free = lambda x, every: own(x) if x.texts and x.name != "a" and (not x.beside or every and x.beside == MAYBE) else 0
    every = not any(free(x, False) for x in order)
    place = (wrapper or {}).get("region")
    if place is not None:
        total, inside = 0, 0
        held: set[int] = set()
        for x in order:
            if x.key == place or id(x) in held:
                held.update(id(k) for k in x.kids)
                inside += free(x, every)
            total += free(x, every)
        if inside < MOST * total or not any(x.key == place for x in order):
            place = None
    if place is None:
        place = region(top, own)
    limit = PLAIN if every else MAYBE  # from here on a part is left out
    blocks: list[str] = []
    line: list[str] = []

    def close() -> None:
        text = SPACE.sub(" ", "".join(line)).strip()
        line.clear()
        if text:
            blocks.append(text)

    stack: list = [(root, False)]
    while stack:
        item, inside = stack.pop()
        if item is None:
            close()
        elif isinstance(item, str):
            line.append(item)
        elif item.name == "br":
            line.append(" ")
        elif item.beside < limit:
            inside = inside or place is None or item.key == place
            keep = inside and item.key not in constant
            edge = item.name in BLOCK
            if edge:
                close()
                stack.append((None, False))
            stack += [(k, inside) for k in reversed(item.kids) if keep or not isinstance(k, str)]
    close()
    return "\n".join(blocks)


def _induce_host(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
    pages = [x or "" for x in table.sort_by([("r", "ascending"), ("html", "ascending")]).column("html").to_pylist()]
    template = frozenset(map(int, filter(None, (table.column("template")[0].as_py() or "").split(","))))
    return pa.table({"host": pa.array([key[0].as_py()], pa.string()), "wrapper": pa.array([json.dumps(induce(pages, template))], pa.string())})


def _mark_kernel(batches):
    for b in batches:
        at, story, path, mark = [], [], [], []
        for k, page in enumerate(b.column(1)):
            own, found = marks(page.as_py())
            at += [k] * len(found)
            story += [own] * len(found)
            path += [x[0] for x in found]
            mark += [x[1] for x in found]
        cols = [b.column(0).take(pa.array(at, pa.int64())), *(pa.array(x, pa.int64()) for x in (story, path, mark))]
        yield pa.RecordBatch.from_arrays(cols, names=["host", "story", "path", "mark"])


def templates(keyed: DataFrame) -> DataFrame:
    """Rows ``(host, template)`` from all pages ``(host, html)``: the marks of a host's template, as text."""
    seen = keyed.mapInArrow(trimmed(_mark_kernel), "host string, story long, path long, mark long").distinct()
    each = seen.groupBy("host", "path", "mark").agg(F.count("*").alias("n"))
    most = each.groupBy("host", "path").agg(F.max_by("mark", "n").alias("mark"), F.max("n").alias("n"), F.sum("n").alias("shown"))
    most = most.where((F.col("n") >= CONSTANT) & (2 * F.col("n") > F.col("shown")))
    return most.groupBy("host").agg(F.array_join(F.sort_array(F.collect_list("mark")), ",").alias("template"))


def _apply(batches):
    wrappers: dict[str, dict] = {}
    for b in batches:
        texts = []
        for page, wrapper in zip(b.column(1), b.column(2)):
            raw = wrapper.as_py()
            if raw is not None and raw not in wrappers:
                if len(wrappers) > 1000:
                    wrappers.clear()
                wrappers[raw] = json.loads(raw)
            texts.append(extract(page.as_py(), wrappers.get(raw)))
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.string()), b.column(3)], names=["id", "text", "url"])


def _host(url: str):
    got = F.lower(F.regexp_extract(F.col(f"`{url}`"), r"^[a-zA-Z][a-zA-Z0-9+.\-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1))
    return F.coalesce(got, F.lit(""))


def _hosts(keyed: DataFrame) -> DataFrame:
    """One row a host: ``n`` pages and the hash under which about four times ``SAMPLE`` different pages lie."""
    seen = keyed.groupBy("host").agg(F.count("*").alias("n"), F.approx_count_distinct("r").alias("different"))
    share = F.least(F.lit(1.0), 4.0 * SAMPLE / F.col("different"))
    return written(seen.select("host", "n", (share * float(1 << 62)).cast("long").alias("under")), "hosts")


def _salted(rows: DataFrame, side: DataFrame, hosts: DataFrame) -> DataFrame:
    """``rows`` joined with one row a host; pages of a host with more than ``HOT`` of them meet copies of its row."""
    hot = hosts.where(F.col("n") > HOT).select("host", F.ceil(F.col("n") / HOT).cast("int").alias("salts"))  # a row for every HOT pages at most
    salts = F.coalesce("salts", F.lit(1))
    left = rows.join(F.broadcast(hot), "host", "left").withColumn("salt", F.pmod("r", salts).cast("int")).drop("salts")
    right = side.join(F.broadcast(hot), "host", "left").withColumn("salt", F.explode(F.sequence(F.lit(0), salts - 1))).drop("salts")
    return left.join(right, ["host", "salt"], "left").drop("salt")


def wrappers(pages: DataFrame, url: str = "url", html: str = "html", sample: int = SAMPLE, hosts: DataFrame | None = None) -> DataFrame:
    """Rows ``(host, wrapper)``; the sample of a host is its ``sample`` different pages of smallest hash."""
    keyed = pages.select(_host(url).alias("host"), F.col(f"`{html}`").alias("html")).where("html <> ''")
    hashed = keyed.withColumn("r", F.xxhash64("html"))
    hosts = _hosts(hashed) if hosts is None else hosts
    # pages under the bound of their host: some dozens of different ones, wherever its pages lie
    near = _salted(hashed.select("host", "r"), hosts.select("host", "under"), hosts).where(F.shiftrightunsigned("r", 2) <= F.col("under"))
    by_host = Window.partitionBy("host").orderBy("r")
    few = near.select("host", "r").distinct().withColumn("k", F.row_number().over(by_host)).where(F.col("k") <= sample)
    few = written(few.select("host", "r"), "page-sample")
    picked = hashed.join(few, ["host", "r"], "left_semi")
    # equal pages of a sample are one page
    one = picked.groupBy("host", "r").agg(F.min("html").alias("html"))
    one = one.join(written(templates(keyed), "page-template"), "host", "left")
    return one.groupBy("host").applyInArrow(_induce_host, "host string, wrapper string")


def main_text(pages: DataFrame, page_id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """Rows ``(id, url, text)`` for every row of ``pages``."""
    kind = pages.schema[page_id].dataType.simpleString()
    short_batches(pages.sparkSession)
    rows = pages.select(F.col(f"`{page_id}`").alias("id"), F.col(f"`{html}`").alias("html"), F.col(f"`{url}`").alias("url"), _host(url).alias("host"))
    hosts = _hosts(rows.where("html <> ''").select("host", F.xxhash64("html").alias("r")))
    made = written(wrappers(pages, url, html, hosts=hosts), "wrappers")
    size = made.agg(F.sum(F.octet_length("wrapper") + F.octet_length("host"))).first()[0] or 0
    if size <= BROADCAST_BYTES:
        joined = rows.join(F.broadcast(made), "host", "left")
    else:
        joined = _salted(rows.withColumn("r", F.xxhash64("html")), made, hosts)
    return joined.select("id", "html", "wrapper", "url").mapInArrow(trimmed(_apply), f"id {kind}, text string, url string")


def html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    return main_text(pages).select(
        F.col("id").alias("page_id"), "url", "text", F.char_length("text").cast("long").alias("n_chars")
    )
