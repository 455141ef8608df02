"""Main-text extraction by wrapper induction over the pages of a host.

Pages become DOM trees; neighbouring siblings of one label collapse into one repeated node, which leaves a small
skeleton. Simple tree matching aligns the distinct skeletons of a host's pages into one template tree. The texts that
stand at a place of it are counted one by one, over the host's pages: a text on nearly all of them is constant, i.e.
part of the template, also among varying siblings; all others fill slots. The main region is the place down to which
one container holds most slot text outside links (an element that says so, article or main, wins if there is one;
names of classes decide only where no container stands out). Its blocks are the content, without constants and
without parts whose labels name menus, notices, adverts, comments and the like.

Every page of a host counts: tasks count by skeleton and align the skeletons in a fixed order, partial templates are
merged by (host, salt), then by host, in the order of their tasks, so a hot host is not gathered in one place and a
task that runs again gives the same. Templates reach the pages by a broadcast while their total size is below a
bound, and by a join on the host beyond it.

Defined cases: null html is empty and gives empty text; a null or odd url forms a host of its own ("");
unclosed and misnested tags close as browsers do for paragraphs, items and cells; elements nested deeper than
DEPTH stand beside each other at that depth, in page order, with all their text; a host with few distinct pages has no
constants; nothing inside a marked article is constant; copies of a page count once for the template; an empty table gives an empty result; other columns are ignored.
"""

import html as entities
import pickle
import re
import uuid

import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, functions as F

from .common import worker_cache, written

#: Elements without content, elements dropped with their content, elements that form blocks.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
DROPPED = set("script style noscript template svg math iframe object canvas head select button textarea title".split())
BLOCKS = set("html body main article section div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table thead tbody tfoot tr td th caption pre blockquote figure figcaption address details summary hr nav header footer aside form fieldset dialog menu center".split())
CLOSES = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}}
BARRIERS = set("ul ol dl table article section div body main td th blockquote".split())
#: Labels of parts that are never main text: by element, and by a word of the class, id or role.
ASIDE_TAGS = set("nav header footer aside form menu dialog".split())
ASIDE_WORDS = set("ad ads advert adverts advertisement advertising sponsored sponsor promo promoted banner nav navbar navigation menu breadcrumb breadcrumbs header masthead footer sidebar aside widget related recommended share sharing social cookie cookies consent notice notices alert popup modal overlay subscribe newsletter signup login comment comments reply replies respond discussion disqus complementary contentinfo search pagination pager toolbar".split())
#: A text is constant at a place if it stands there on this share of the host's pages that have the place, and they are at
#: least so many. Partial counts below the second share are left out once a place has more texts than KEPT.
CONSTANT_SHARE, CONSTANT_PAGES, PARTIAL_SHARE, KEPT = 0.75, 3, 0.3, 64
#: A container holds the content if it has this share of the slot text; which elements are containers.
REGION_SHARE = 0.7
CONTAINERS = set("html body div section article main td table tbody tr center fieldset details".split())
#: Depth of the trees; skeletons of a host that a task holds before it aligns them.
DEPTH, SHAPES = 100, 2000
#: Templates up to so many bytes in all are broadcast.
BROADCAST_BYTES = 16 << 20

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?\]\]>|<[!?][^>]*>|<(script|style|noscript|template|iframe|textarea|title)\b[^>]*>.*?(?:</\1\s*>|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>", re.S | re.I)
NAMED = re.compile(r"""\b(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.I)


class Node:
    __slots__ = ("tag", "label", "children", "parts", "aside", "links", "chars", "runs")

    def like(self) -> "Node":
        return Node(self.tag, self.label, self.aside)

    def __init__(self, tag: str, label: str, aside: bool):
        self.tag, self.label, self.aside = tag, label, aside
        self.children, self.parts, self.links, self.chars = [], [], 0, 0


def parse(html: str) -> Node:
    """DOM of block elements; `parts` holds text and child blocks in page order."""
    root = Node("#root", "#root", False)
    stack, at, in_link, dropped = [root], 0, False, 0

    def attach(node):
        """Below the innermost open element, or at DEPTH beside it."""
        above = stack[min(len(stack), DEPTH) - 1]
        above.children.append(node)
        above.parts.append(node)

    def add(text):
        if text and not dropped:
            node = stack[-1]
            if len(stack) > DEPTH and stack[DEPTH - 1].parts[-1] is not node:  # what follows a deep element comes after it
                if not text.strip():
                    return
                node = stack[-1] = node.like()
                stack[DEPTH - 1].children.append(node)
                stack[DEPTH - 1].parts.append(node)
            node.parts.append(text)
            n = len(text.strip())
            node.chars += n
            node.links += n * in_link

    for m in TOKEN.finditer(html):
        if m.start() > at:
            add(html[at : m.start()])
        at = m.end()
        if m[1] or not m[3]:
            continue
        tag, closing = m[3].lower(), bool(m[2])
        if dropped and tag in ("body", "main", "article"):
            dropped = 0
        if tag in DROPPED:
            dropped = max(0, dropped + (-1 if closing else 0 if m[4].endswith("/") else 1))
        elif tag == "a":
            in_link = not closing
        elif tag == "br":
            add(" ")
        elif tag in BLOCKS and not dropped:
            if closing:
                for i in range(len(stack) - 1, 0, -1):
                    if stack[i].tag == tag:
                        del stack[i:]
                        break
                continue
            if tag in CLOSES or tag not in ("a",) and stack[-1].tag == "p":
                closes = CLOSES.get(tag, {"p"}) | {"p"}
                for i in range(len(stack) - 1, 0, -1):
                    if stack[i].tag in closes:
                        del stack[i:]
                        break
                    if stack[i].tag in BARRIERS:
                        break
            names = {a.lower(): b or c or d for a, b, c, d in NAMED.findall(m[4])} if m[4] else {}
            words = re.findall(r"[a-z]+|\d+", " ".join(names.values()).lower()) if names else ()
            node = Node(tag, tag + "".join(f" {k}={names[k]}" for k in ("id", "class", "role") if k in names), tag in ASIDE_TAGS or not ASIDE_WORDS.isdisjoint(words))
            attach(node)
            if tag not in VOID and not m[4].endswith("/"):
                stack.append(node)
    if at < len(html):
        add(html[at:])
    return root


def clean(text: str) -> str:
    return " ".join((entities.unescape(text) if "&" in text else text).split())


def skeleton(node: Node):
    """(label, children) with runs of neighbours of one label and alike structure collapsed; the node keeps its runs."""
    out, node.runs = [], []
    for child in node.children:
        made = skeleton(child)
        if out and alike(out[-1], made):
            out[-1] = merge_shapes(out[-1], made)
            node.runs[-1].append(child)
        else:
            out.append(made)
            node.runs.append([child])
    return node.label, tuple(out)


def size(shape) -> int:
    return 1 + sum(map(size, shape[1]))


def alike(a, b) -> bool:
    """Two shapes that share more than half of the larger one."""
    return a == b or a[0] == b[0] and 2 * match(a, b, {}) > max(size(a), size(b))


def merge_shapes(a, b):
    """One shape that has all children of two nodes of one label, aligned by simple tree matching."""
    if a == b:
        return a
    out, i, j = [], 0, 0
    for x, y in [*align(a[1], b[1]), (len(a[1]), len(b[1]))]:
        out += [*a[1][i:x], *b[1][j:y]]
        if x < len(a[1]):
            out.append(merge_shapes(a[1][x], b[1][y]))
        i, j = x + 1, y + 1
    return a[0], tuple(out)


def match(a, b, memo: dict) -> int:
    """Size of the largest simple tree matching of two shapes."""
    if a[0] != b[0]:
        return 0
    if (key := (id(a), id(b))) not in memo:
        row = [0] * (len(b[1]) + 1)
        for x in a[1]:
            new = [0]
            for j, y in enumerate(b[1]):
                new.append(max(new[j], row[j + 1], row[j] + match(x, y, memo)))
            row = new
        memo[key] = row[-1] + 1
    return memo[key]


def align(a, b) -> list:
    """Pairs of indices of matched children in two sequences, in order."""
    memo: dict = {}
    best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            best[i + 1][j + 1] = max(best[i][j + 1], best[i + 1][j], best[i][j] + match(x, y, memo))
    pairs, i, j = [], len(a), len(b)
    while i and j:
        got = match(a[i - 1], b[j - 1], memo)
        if got and best[i][j] == best[i - 1][j - 1] + got:
            pairs.append((i - 1, j - 1))
            i, j = i - 1, j - 1
        elif best[i][j] == best[i - 1][j]:
            i -= 1
        else:
            j -= 1
    return pairs[::-1]


class Template:
    """Aligned tree of a host: nodes [label, children, place]; stats by place: pages, texts, characters, those in links,
    whether it repeats on a page, and on how many pages each text (by its hash) stands."""

    def __init__(self, saved: bytes | None = None):
        self.root, self.stats, self.next = pickle.loads(saved) if saved else (["#root", [], 0], {}, 1)
        self.places: dict = {}

    def saved(self) -> bytes:
        return pickle.dumps((self.root, self.stats, self.next))

    def _shape(self, node):
        return node[0], tuple(self._shape(c) for c in node[1])

    def _grow(self, node, shape):
        """Aligns a shape below a template node, adds what is new; gives (place, children, label) like the shape."""
        own, new = [self._shape(c) for c in node[1]], shape[1]
        out, i, j, kids = [], 0, 0, []
        for x, y in [*align(tuple(own), new), (len(own), len(new))]:
            kids += node[1][i:x]
            for s in new[j:y]:
                fresh = [s[0], [], self.next]
                self.next += 1
                kids.append(fresh)
                out.append(self._grow(fresh, s))
            if x < len(own):
                kids.append(node[1][x])
                out.append(self._grow(node[1][x], new[y]))
            i, j = x + 1, y + 1
        node[1] = kids
        return node[2], tuple(out), node[0]

    def place(self, shape):
        if shape not in self.places:
            self.places[shape] = self._grow(self.root, shape)
        return self.places[shape]

    def count(self, place: int, more: list):
        add_stats(self.stats.setdefault(place, new_stats()), more)

    def learn(self, shapes: dict):
        """shapes: shape -> stats of its nodes, in preorder. They are aligned in a fixed order."""
        for shape, stats in sorted(shapes.items()):
            for place, more in zip(preorder(self.place(shape)), stats):
                self.count(place[0], more)

    def absorb(self, other: "Template"):
        def walk(theirs, ours):
            yield theirs[2], ours[0]
            for c, o in zip(theirs[1], ours[1]):
                yield from walk(c, o)

        for theirs, ours in walk(other.root, self.place(other._shape(other.root))):
            if theirs in other.stats:
                self.count(ours, other.stats[theirs])

    def settle(self):
        """(place -> hashes of its constant texts, place of the main region)"""
        constant = {p: {h for h, n in s[5].items() if n >= CONSTANT_SHARE * s[0]} for p, s in self.stats.items() if s[0] >= CONSTANT_PAGES}
        constant = {p: h for p, h in constant.items() if h}
        best, plain, named = (-1.0, None), {}, {}

        def mass(node, depth, marked=False):
            nonlocal best
            label = node[0].split(" ", 1)
            aside = label[0] in ASIDE_TAGS or not ASIDE_WORDS.isdisjoint(re.findall(r"[a-z]+", label[1].lower() if len(label) > 1 else ""))
            marked = marked or label[0] == "article" and not aside
            if marked:  # what repeats inside it is content all the same
                constant.pop(node[2], None)
            pages, texts, chars, links, _, kept = self.stats.get(node[2], new_stats())
            fixed = sum(kept[h] for h in constant.get(node[2], ()))
            own = max(0, chars - 2 * links) * (1 - fixed / max(1, texts))
            inner = [mass(c, depth + 1, marked) for c in node[1]]
            plain[node[2]] = own + sum(plain[c[2]] for c in node[1])
            named[node[2]] = 0 if aside else own + sum(inner)
            total = named[node[2]]
            if total and (label[0] in ("article", "main") or "role=main" in node[0]) and total * 1.02**depth > best[0]:
                best = total * 1.02**depth, node[2]
            return total

        mass(self.root, 0)
        region = best[1]
        for held in (plain, named):
            if region is None:
                node, least = self.root, REGION_SHARE * held[0]
                while least and (inner := [c for c in node[1] if held[c[2]] >= least and c[0].split(" ", 1)[0] in CONTAINERS and not self.stats.get(c[2], new_stats())[4]]):
                    node = max(inner, key=lambda c: (held[c[2]], -c[2]))
                if node[0].split(" ", 1)[0] not in ("#root", "html", "body"):
                    region = node[2]
        return constant, region


def new_stats() -> list:
    return [0, 0, 0, 0, False, {}]


def add_stats(to: list, more: list) -> None:
    for i in range(4):
        to[i] += more[i]
    to[4] = to[4] or more[4]
    for h, n in more[5].items():
        to[5][h] = to[5].get(h, 0) + n
    if len(to[5]) > KEPT:
        least = PARTIAL_SHARE * to[0]
        if least > 2:  # a text of few pages in all cannot be constant
            to[5] = {h: n for h, n in to[5].items() if n >= least}


def preorder(placed):
    yield placed
    for c in placed[1]:
        yield from preorder(c)


def own_text(node: Node) -> int:
    """Hash of a node's text without that of its children; 0 if it has none."""
    text = clean(" ".join(p for p in node.parts if isinstance(p, str)))
    return xxhash.xxh3_64_intdigest(text.encode("utf-8", "replace")) if text else 0


def page_stats(root: Node, shape) -> list:
    """Stats of one page for each node of its skeleton, in preorder."""
    number: dict = {}

    def numbered(shape):
        at = len(number)
        number[at] = None
        return at, tuple(numbered(c) for c in shape[1]), shape[0]

    placed = numbered(shape)
    stats = [new_stats() for _ in number]
    for node, place in located(root, placed):
        s = stats[place]
        s[4] = s[4] or s[0] > 0
        s[0] = 1
        s[2] += node.chars
        s[3] += node.links
        if h := own_text(node):
            s[1] += 1
            s[5][h] = 1
    return stats


def located(node: Node, placed):
    """(DOM node, place) for all nodes that a placed shape covers; the nodes of a run share its place."""
    yield node, placed[0]
    if [r[0].label for r in node.runs] == [c[2] for c in placed[1]]:
        pairs = [(i, i) for i in range(len(node.runs))]
    else:  # the run's shape has children that this node lacks
        pairs = align(skeleton(node)[1], tuple(map(_shape_of, placed[1])))
    for x, y in pairs:
        for child in node.runs[x]:
            yield from located(child, placed[1][y])


def _shape_of(placed):
    return placed[2], tuple(map(_shape_of, placed[1]))


def blocks(node: Node, banned) -> list:
    """Cleaned texts of the blocks below a node in page order, without asides and banned nodes."""
    out, line = [], []

    def flush():
        text = clean("".join(line))
        line.clear()
        if text:
            out.append(text)

    def walk(n):
        for p in n.parts:
            if isinstance(p, str):
                if n not in banned:
                    line.append(p)
            elif not p.aside:
                flush()
                walk(p)
                flush()

    walk(node)
    flush()
    return out


def main_text(html: str, template: Template, constant: dict, region) -> str:
    """Blocks of the main region joined by blank lines; of the whole page without asides if the page lacks the region."""
    root = parse(html)
    at = list(located(root, template.place(skeleton(root))))
    banned = {n for n, p in at if p in constant and own_text(n) in constant[p]}
    tops = [n for n, p in at if p == region and not n.aside] if region else []
    return "\n\n".join(b for n in tops or [root] for b in blocks(n, banned))


def host_of(url):
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]+)", 1)), F.lit(""))


PARTIAL = "host string, salt int, task int, template binary"


def _partials(made: dict, salt, task):
    """A row for each host: (host, salt, task, template)."""
    return pa.RecordBatch.from_arrays([pa.array(list(made), pa.string()), pa.array([salt] * len(made), pa.int32()), pa.array([task] * len(made), pa.int32()), pa.array([t.saved() for t in made.values()], pa.binary())], names=["host", "salt", "task", "template"])


def _reduced(parts: DataFrame, *keys: str) -> DataFrame:
    """Merges the partial templates of each key, in the order of their tasks."""

    def absorb(batches):
        key, made = None, None
        for batch in batches:
            for host, salt, task, saved in zip(*(batch.column(i).to_pylist() for i in range(4))):
                if (host, salt) == key:
                    made.absorb(Template(saved))
                    continue
                if key:
                    yield _partials({key[0]: made}, key[1], key[1])
                key, made = (host, salt), Template(saved)
        if key:
            yield _partials({key[0]: made}, key[1], key[1])

    return parts.repartition(*keys).sortWithinPartitions("host", "salt", "task").mapInArrow(absorb, PARTIAL)


def induce_templates(pages: DataFrame, salts: int = 32) -> DataFrame:
    """host, template (saved) of pages (page_id, url, html, host)."""

    def learn(batches):
        shapes: dict = {}
        made: dict = {}

        def aligned(host):
            made.setdefault(host, Template()).learn(shapes.pop(host))

        for batch in batches:
            for host, html in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                root = parse(html)
                shape = skeleton(root)
                own, stats = shapes.setdefault(host, {}), page_stats(root, shape)
                if shape in own:
                    for to, more in zip(own[shape], stats):
                        add_stats(to, more)
                else:
                    own[shape] = stats
                if len(own) > SHAPES:
                    aligned(host)
        for host in list(shapes):
            aligned(host)
        task = TaskContext.get().partitionId()
        yield _partials(made, task % salts, task)

    parts = pages.select("host", "html").distinct().mapInArrow(learn, PARTIAL)
    merged = _reduced(parts, "host", "salt")
    return _reduced(merged.select("host", F.lit(0).alias("salt"), F.col("salt").alias("task"), "template"), "host").select("host", "template")


def extract_main_text(pages: DataFrame, page_id: str = "page_id", url: str = "url", html: str = "html", broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """page_id, url, text of every page."""
    spark = pages.sparkSession
    rows = pages.select(pages[page_id].cast("long").alias("page_id"), pages[url].cast("string").alias("url"), F.coalesce(pages[html].cast("string"), F.lit("")).alias("html"))
    rows = rows.withColumn("host", host_of(F.col("url")))
    templates = written(induce_templates(rows), spark, "templates")
    total = templates.agg(F.coalesce(F.sum(F.octet_length("template")), F.lit(0))).first()[0]
    small = total <= broadcast_bytes
    if small:
        shared, token = spark.sparkContext.broadcast({r.host: bytes(r.template) for r in templates.collect()}), uuid.uuid4().hex
        rows = rows.withColumn("template", F.lit(None).cast("binary"))
    else:
        rows = rows.join(templates, "host")

    def extract(batches):
        ready = worker_cache("wrappers", token, dict) if small else {}
        for batch in batches:
            texts = []
            for host, html, saved in zip(*(batch.column(i).to_pylist() for i in (2, 3, 4))):
                if host not in ready:
                    if not small and len(ready) > 100:
                        ready.clear()
                    template = Template(shared.value[host] if small else saved)
                    ready[host] = template, *template.settle()
                texts.append(main_text(html, *ready[host]))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string())], names=["page_id", "url", "text"])

    return rows.select("page_id", "url", "host", "html", "template").mapInArrow(extract, "page_id long, url string, text string")
