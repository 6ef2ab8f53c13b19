"""Main text of web pages by wrapper induction.

Text that stands at one path on more than half of a host's distinct pages is its template.
Every distinct page is aligned with another of its host by simple tree matching; the lowest
matched container that holds nearly all other text of all of them is the host's content slot; an
article or main part goes first among containers that do. Every page of the host then gives the
text of that slot, without template text and without what is marked as navigation, notices,
comments and the like.
"""

from __future__ import annotations

import re
from collections.abc import Generator, Iterator
from html import unescape

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.scratch import cut
from .common import batch, table
from .urls import parse as parse_url

MARKUP = re.compile(r"""<!--.*?(?:--!?>|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']++|"[^"]*+"|'[^']*+')*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)>|<[!?/][^>]*>""", re.S)
ATTRIBUTE = re.compile(r"""([^\s=/"'<>]+)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""")

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noframes noembed noscript".split())
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre search section select summary table tbody td tfoot th thead tr ul caption br".split()
)
CLOSES_P = BLOCK - frozenset("br td th tr tbody thead tfoot caption option legend summary head body html".split())
SIBLINGS = {"li": ({"li"}, {"ul", "ol", "menu", "dir"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select"})}
#: Elements that hold no main text.
DROP = frozenset("head script style template noscript nav aside footer form iframe object embed applet canvas svg math audio video map select button input textarea dialog menu noframes noembed search".split())
ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar form toolbar".split())
#: Words in a class or id that name no main text.
WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense banner sponsor sponsored promo promotion menu menubar nav navbar navigation breadcrumb breadcrumbs sidebar aside rail widget widgets footer footnav masthead topbar cookie cookies consent gdpr notice notices popup modal overlay newsletter subscribe subscription signup login comment comments commentlist disqus respond reply replies discussion share sharing social related recommended recommendations pagination pager toolbar skip hidden".split()
)
CONTAINERS = frozenset("body div section article main td center table tbody tr #".split())


class Node:
    __slots__ = ("tag", "name", "kids", "bad", "up")

    def __init__(self, tag: str, name: str, bad: bool, up: "Node | None"):
        self.tag, self.name, self.bad, self.up, self.kids = tag, name, bad, up, []


def _describe(tag: str, attributes: str) -> tuple[str, bool]:
    """(name, whether it holds no main text) of an element."""
    bad = tag in DROP
    if not attributes.strip(" /\t\n"):
        return tag, bad
    a = {}
    for k, v in ATTRIBUTE.findall(attributes):
        a.setdefault(k.lower(), v.strip("\"'"))
    names = f"{a.get('class', '')} {a.get('id', '')}".lower()
    if tag not in ("html", "body", "main"):
        bad = bad or not WORDS.isdisjoint(re.split(r"[^a-z]+", names)) or "hidden" in a or a.get("aria-hidden") == "true" or a.get("role", "").lower() in ROLES
        bad = bad or "display:none" in a.get("style", "").replace(" ", "").lower()
    return f"{tag}.{'.'.join(names.split())}" if names.strip() else tag, bad


def parse(html: str) -> Node:
    """A tree of nodes and texts (references decoded). Missing end tags are supplied, stray ones ignored."""
    root = here = Node("#", "#", False, None)
    at, n = 0, len(html)
    while at < n:
        m = MARKUP.search(html, at)
        text = html[at : m.start() if m else n]
        if text and not text.isspace():
            here.kids.append(unescape(text) if "&" in text else text)
        elif text:
            here.kids.append(" ")
        if not m:
            break
        at = m.end()
        tag = (m[2] or m[5] or "").lower()
        if not tag:
            if m[0].startswith("<![CDATA["):
                here.kids.append(m[0][9:-3])
            continue
        if m[1] or m[4]:
            up = here
            while up is not None and up.tag != tag:
                if tag not in BLOCK and up.tag in BLOCK:  # an inline end tag closes no block
                    up = None
                    break
                up = up.up
            if up is not None and up.up is not None:
                here = up.up
            continue
        if tag in CLOSES_P:
            up = here
            while up is not None and up.tag not in ("p", "article", "div", "section", "td", "th", "body", "#", "button", "li"):
                up = up.up
            if up is not None and up.tag == "p":
                here = up.up
        if tag in SIBLINGS:
            ends, bounds = SIBLINGS[tag]
            up, last = here, None
            while up is not None and up.tag not in bounds:
                if up.tag in ends:
                    last = up
                up = up.up
            if last is not None:
                here = last.up
        name, bad = _describe(tag, m[3] or m[6] or "")
        if tag == "header" and not _within(here, "article"):
            bad = True
        node = Node(tag, name, bad, here)
        here.kids.append(node)
        if tag in RAW:
            end = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*>", re.I).search(html, at)
            if not bad and tag not in ("title", "noscript"):
                node.kids.append(html[at : end.start() if end else n])
            at = end.end() if end else n
        elif tag not in VOID:
            here = node
    return root


def _within(node: Node | None, tag: str) -> bool:
    while node is not None:
        if node.tag == tag:
            return True
        node = node.up
    return False


def below(path: int, name: str) -> int:
    """The path one element further down. Paths are hashes, so that a deep page needs no more room than a flat one."""
    return xxhash.xxh3_64_intdigest(f"{path}>{name}")


def placed(node: Node, path: int = 0) -> list[tuple[Node, int, str]]:
    """(block, path, text) of the blocks below node in order, without bad subtrees. Paths are made of block elements; 0 is the page's."""
    out: list[tuple[Node, int, str]] = []
    held: list[str] = []

    def flush(block: Node, where: int) -> None:
        text = " ".join("".join(held).split())
        held.clear()
        if text:
            out.append((block, where, text))

    open_ = [(iter(node.kids), path, node, False)]
    while open_:
        kids, where, block, own = open_[-1]
        for k in kids:
            if isinstance(k, str):
                held.append(k)
            elif not k.bad:
                if k.tag in BLOCK:
                    flush(block, where)
                    open_.append((iter(k.kids), below(where, k.name), k, True))
                else:
                    open_.append((iter(k.kids), where, block, False))
                break
            elif k.tag in BLOCK:
                flush(block, where)
        else:
            open_.pop()
            if own:
                flush(block, where)
    flush(node, path)
    return out


def blocks(node: Node, drop: frozenset[int] = frozenset(), path: int = 0) -> list[str]:
    """Texts of the blocks below node in order, without template texts (hashes of path and text)."""
    return [t for _, p, t in placed(node, path) if not (drop and fingerprint(p, t) in drop)]


def fingerprint(path: int, text: str) -> int:
    return xxhash.xxh3_64_intdigest(f"{path}\n{text}") - (1 << 63)


def _matching(a: Node, b: Node) -> Generator[tuple[Node, Node], tuple[int, list], tuple[int, list]]:
    """match of two nodes of one name; asks for those of their children by yielding them."""
    x, y = [k for k in a.kids if isinstance(k, Node)], [k for k in b.kids if isinstance(k, Node)]
    best = [[(0, None)] * (len(y) + 1) for _ in range(len(x) + 1)]
    for i in range(1, len(x) + 1):
        for j in range(1, len(y) + 1):
            options = [(best[i - 1][j][0], "up"), (best[i][j - 1][0], "left")]
            if x[i - 1].name == y[j - 1].name:
                w, pairs = yield x[i - 1], y[j - 1]
                options.append((best[i - 1][j - 1][0] + w, pairs))
            best[i][j] = max(options, key=lambda o: o[0])
    i, j, steps = len(x), len(y), []
    while i and j:
        step = best[i][j][1]
        if step == "up":
            i -= 1
        elif step == "left":
            j -= 1
        else:
            steps.append(step)
            i, j = i - 1, j - 1
    return best[len(x)][len(y)][0] + 1, [(a, b), steps]


def match(a: Node, b: Node) -> tuple[int, list[tuple[Node, Node]]]:
    """Simple tree matching: the largest order-keeping set of matched nodes, and its pairs. Trees may be of any depth."""
    if a.name != b.name:
        return 0, []
    running, done = [_matching(a, b)], None
    while running:
        try:
            running.append(_matching(*running[-1].send(done)))
            done = None
        except StopIteration as end:
            running.pop()
            done = end.value
    pairs, open_ = [], [done[1]]
    while open_:
        pair, steps = open_.pop()
        pairs.append(pair)
        open_ += steps
    return done[0], pairs


def outline(root: Node) -> tuple[list, ...]:
    """What alignment needs of a page: (paths, depths, kinds) of its elements in order, (at, texts, sizes) of its blocks.

    kind: 1 a container, 2 an article, 3 a main part, 0 another element. at: the block's place
    among the elements. texts: fingerprints.
    """
    paths, depths, kinds, place = [], [], [], {}
    open_ = [(root, 0, 0)]
    while open_:
        n, path, depth = open_.pop()
        place[id(n)] = len(paths)
        paths.append(path)
        depths.append(depth)
        kinds.append({"article": 2, "main": 3}.get(n.tag, int(n.tag in CONTAINERS and n.tag not in ("#", "body"))))
        open_ += [(k, below(path, k.name), depth + 1) for k in reversed(n.kids) if isinstance(k, Node)]
    held = placed(root)
    return paths, depths, kinds, [place[id(n)] for n, _, _ in held], [fingerprint(where, t) for _, where, t in held], [len(t) for _, _, t in held]


def aligned(a: dict, b: dict) -> tuple[range | set[int], range | set[int]]:
    """Places of the elements that simple tree matching pairs off in two outlines (paths, depths)."""
    if a["paths"] == b["paths"] and a["depths"] == b["depths"]:
        return range(len(a["paths"])), range(len(b["paths"]))
    trees = []
    for page in (a, b):
        up: list[Node] = []
        for i, (path, depth) in enumerate(zip(page["paths"], page["depths"])):
            node = Node(i, path, False, None)
            if depth:
                up[depth - 1].kids.append(node)
            up[depth:] = [node]
        trees.append(up[0])
    _, pairs = match(*trees)
    return {p.tag for p, _ in pairs}, {q.tag for _, q in pairs}


def weigh(page: dict, matched: range | set[int], template: frozenset[int], weights: dict[int, list]) -> None:
    """Add to weights, by path, the text below each matched element that is no template: [text, depth, kind]. The page's whole is at 0."""
    held = [0] * len(page["paths"])
    for at, text, size in zip(page["at"], page["texts"], page["sizes"]):
        if text not in template:
            held[at] += size
    line: list[int] = []
    above = []
    for i, depth in enumerate(page["depths"]):
        line[depth:] = [i]
        above.append(line[depth - 1] if depth else -1)
    for i in range(len(held) - 1, 0, -1):
        held[above[i]] += held[i]
    for i, own in enumerate(held):
        if own and (i == 0 or page["kinds"][i] and i in matched):
            weights.setdefault(page["paths"][i], [0, page["depths"][i], page["kinds"][i]])[0] += own


def extract(html: str, slot: int | None, template: frozenset[int]) -> str:
    """Main text of one page: of the slot, where the page has it; else of its articles, its main part or its body.

    A page whose every text is template keeps that of its slot, articles or main part.
    """
    root, wanted = parse(html), None if slot is None else slot + (1 << 63)
    found: list[tuple[Node, int]] = []
    articles: list[tuple[Node, int]] = []
    mains: list[tuple[Node, int]] = []
    open_ = [(root, 0, 0, False, False)]
    while open_:
        n, where, path, within, inside = open_.pop()
        if n is not root:
            where = below(where, n.name)
            if where == wanted and not within:
                found.append((n, path))
                within = True
            if n.tag == "article":
                if not inside:
                    articles.append((n, path))
                inside = True
            if n.tag == "main":
                mains.append((n, path))
        open_ += [(k, where, below(path, k.name) if k.tag in BLOCK else path, within, inside) for k in reversed(n.kids) if isinstance(k, Node) and not k.bad]

    body = [(root, 0)]
    for choice, drop in [(c, template) for c in (found, articles, mains, body)] + [(c, frozenset()) for c in (found, articles, mains)]:
        text = "\n".join(t for n, p in choice for t in blocks(n, drop, p))
        if text:
            return text
    return ""


def templates(pages: DataFrame, html: str = "html", part: int = 64) -> DataFrame:
    """(host, slot, template) for every host with two distinct pages or more. pages: (host, html).

    Copies of a page count once. A host on which no text is outside the template has none. All
    distinct pages of a host are dealt into parts of about `part` by a hash; in each, the pages
    form a ring in which each is aligned with both neighbours, like ones side by side. The slot is
    the lowest container, matched with a neighbour, that holds nine tenths of the text of all pages
    that is no template; of those that do, an article or main part goes first.
    """
    pages = pages.where(F.expr("host <> ''") & (F.col(html) != "")).select("host", F.xxhash64(html).alias("pick"), F.col(html).alias("h"))
    lists = {"paths": pa.list_(pa.int64()), "depths": pa.list_(pa.int32()), "kinds": pa.list_(pa.int8()), "at": pa.list_(pa.int32()), "texts": pa.list_(pa.int64()), "sizes": pa.list_(pa.int32())}
    names = "paths array<long>, depths array<int>, kinds array<byte>, at array<int>, texts array<long>, sizes array<int>"

    def outlines(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("host", pa.string()), ("pick", pa.int64()), ("shape", pa.int64()), *lists.items()])
        for b in batches:
            rows = []
            for h in b.column(2).to_pylist():
                paths, depths, *rest = outline(parse(h))
                shape = xxhash.xxh3_64_intdigest(repr((paths, depths))) - (1 << 63)
                rows.append((shape, [p - (1 << 63) for p in paths], depths, *rest))
            yield batch(schema, b.column(0), b.column(1), *(zip(*rows) if rows else [[]] * 7))

    seen = cut(pages.mapInArrow(outlines, f"host string, pick long, shape long, {names}").dropDuplicates(["host", "pick"]))
    hosts = cut(seen.groupBy("host").agg(F.count(F.lit(1)).alias("n")).where("n >= 2"))
    few = hosts.count() <= 100_000
    hosts = F.broadcast(hosts) if few else hosts
    held = seen.select("host", F.explode(F.array_distinct("texts")).alias("t")).groupBy("host", "t").agg(F.count(F.lit(1)).alias("k"))
    held = held.join(hosts, "host").withColumn("common", F.expr("2 * k > n"))
    held = held.groupBy("host").agg(F.collect_list(F.when(F.col("common"), F.col("t"))).alias("template"), F.bool_and("common").alias("all"))
    held = cut(held.select("host", F.expr("if(all, cast(array() as array<bigint>), sort_array(template))").alias("template")))
    dealt = seen.join(hosts, "host").withColumn("part", F.expr(f"pmod(pick, greatest(1, n div {part}))")).drop("n")
    dealt = dealt.join(F.broadcast(held) if few else held, "host", "left").repartition("host", "part").sortWithinPartitions("host", "part", "shape", "pick")

    def rings(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[str, dict[int, list]]]:
        key, first, last, template, weights = None, None, None, frozenset(), {}

        def close() -> Iterator[tuple[str, dict[int, list]]]:
            if key:
                a, b = aligned(last, first)
                weigh(last, last["matched"].union(a), template, weights)
                if first is not last:
                    weigh(first, first["matched"].union(b), template, weights)
                yield key[0], weights

        for b in batches:
            for i, row in enumerate(b.select(["host", "part", *lists]).to_pylist()):
                row["matched"] = set()
                if (row["host"], row["part"]) != key:
                    yield from close()
                    key, first, template, weights = (row["host"], row["part"]), row, frozenset(b.column("template")[i].as_py() or ()), {}
                else:
                    for page, matched in zip((last, row), aligned(last, row)):
                        page["matched"].update(matched)
                    if last is not first:
                        weigh(last, last["matched"], template, weights)
                last = row
        yield from close()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("host", pa.string()), ("path", pa.int64()), ("held", pa.int64()), ("depth", pa.int32()), ("kind", pa.int32())])
        for host, weights in rings(batches):
            if weights:
                yield batch(schema, [host] * len(weights), list(weights), *zip(*weights.values()))

    found = dealt.mapInArrow(run, "host string, path long, held long, depth int, kind int")
    found = cut(found.groupBy("host", "path", "depth", "kind").agg(F.sum("held").alias("held")))
    total = found.where("depth = 0").select("host", F.col("held").alias("total"))
    order = F.expr("case kind when 2 then struct(0 as a, depth as b, path as c) when 3 then struct(1 as a, depth as b, path as c) else struct(2 as a, -depth as b, path as c) end")
    slots = found.where("kind > 0").join(total, "host").where("10 * held >= 9 * total").groupBy("host").agg(F.min_by("path", order).alias("slot"))
    return cut(held.join(slots, "host", "left").select("host", "slot", "template"))


def main_text(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars), one row per row of pages. Null html is empty and gives empty text.

    Hosts with one distinct page, and rows without a host, have no template; their articles, main
    part or body give the text.
    """
    d = pages.select(F.col(key).alias("page_id"), F.col(url).alias("url"), F.col(html).alias("html"), parse_url(F.col(url))[0].alias("host"))
    known = templates(d.select("host", "html"))
    small = known.count() <= 50_000  # a bounded side is broadcast, any other is joined by hash
    d = d.join(F.broadcast(known) if small else known, "host", "left").select("page_id", "url", "html", "slot", "template")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])
        for b in batches:
            texts = [extract(h or "", s, frozenset(t or ())) for h, s, t in zip(*(b.column(i).to_pylist() for i in (2, 3, 4)))]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], schema=schema)

    return d.mapInArrow(run, "page_id long, url string, text string, n_chars long")


def op10_wrapper_induction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main_text(table(spark, sf_dir, "pages"))
