"""Main text of web pages: site templates found by counting element subtrees per host, then removed."""

from __future__ import annotations

import hashlib
import html as entities
import re
import struct
import uuid
import zlib
from collections.abc import Iterator
from contextlib import contextmanager, nullcontext

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progagg.llm.common import BATCH_BYTES, open_fs, read_tasks, scratch, small_batches, stored

#: A subtree on at least so many distinct pages of a host is part of its template.
MIN_PAGES = 3
#: It is on at least so large a part of the host's distinct pages, too; in article and main elements, of their distinct contents.
SHARE = 0.05
MAIN_SHARE = 0.5
#: Subtrees on so many pages are broadcast, MOST_BROADCAST of them (or hosts) at most; the others are joined.
MANY_PAGES = 500
MOST_BROADCAST = 100_000
#: A task reads the pages of parts of the block files; a page belongs to the part that it starts in.
PART_BYTES = 1 << 20

# Element kinds of the HTML standard, and words that mark page furniture.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe svg object select button canvas audio video noembed noframes xmp".split())
FURNITURE = frozenset("nav header footer aside form dialog menu head annotation annotation-xml".split()) | RAW
BLOCKS = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre search section summary table tbody td tfoot th thead tr ul".split())
MARKS = frozenset("ad ads adv advert adverts advertisement advertisements adsense sponsor sponsored sponsors promo promos promotion promotions banner banners nav navbar navigation menu menus topbar sidebar sidebars side-bar rail header masthead footer foot cookie cookies consent gdpr notice notices alert alerts popup modal overlay newsletter subscribe subscription signup login search breadcrumb breadcrumbs pagination pager comment comments commentlist disqus replies respond share sharing social related recommended widget widgets toolbar skip-link copyright".split())
ROLES = frozenset("navigation banner contentinfo complementary search form alert alertdialog dialog menu menubar toolbar".split())
MAIN = frozenset(("article", "main"))

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>?|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)|[^<]+|<", re.S)
_ATTR = re.compile(r"([^\s=/\"'<>]+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))|([^\s=/\"'<>]+)")
_SPACE = re.compile(r"\s+")
_P_ENDS = BLOCKS - {"td", "th", "tr", "tbody", "thead", "tfoot", "option", "optgroup", "legend", "body", "html"}


class Node:
    __slots__ = ("tag", "attrs", "kids", "junk", "hinted", "digest", "holds")

    def __init__(self, tag: str, attrs: str, junk: bool, hinted: bool = False):
        self.tag, self.attrs, self.junk, self.hinted = tag, attrs, junk, hinted  # hinted: junk by class or id only
        self.kids: list[Node | str] = []


def _is_junk(tag: str, attrs: str) -> tuple[bool, bool]:
    """(page furniture, by its class or id only): by element name, role, hidden state or a class or id all of whose names are made of furniture words."""
    if tag in FURNITURE:
        return True, False
    if not attrs or tag in MAIN or tag in ("body", "html"):
        return False, False
    hinted = False
    for m in _ATTR.finditer(attrs):
        name, value = (m[1] or m[5] or "").lower(), m[2] or m[3] or m[4] or ""
        if name == "hidden" or (name == "aria-hidden" and value.lower() == "true"):
            return True, False
        if name == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
            return True, False
        if name == "role" and value.lower() in ROLES:
            return True, False
        if name in ("class", "id"):
            names = value.lower().split()
            hinted |= bool(names) and all(word in MARKS or MARKS.issuperset(re.split(r"[-_]+", word)) for word in names)
    return hinted, hinted


def parse(page: str) -> Node:
    """A forgiving tree: void elements, raw elements, implied ends of p, li, dt, dd, td, tr and option."""
    root = Node("html", "", False)
    stack = [root]
    at, low = 0, None
    while at < len(page):
        m = _TOKEN.match(page, at)
        at = m.end()
        tag = m[2] or m[5]
        if tag is None:
            part = m[0]
            if part[0] != "<" or part == "<":
                stack[-1].kids.append(part)
            elif part.startswith("<![CDATA["):
                stack[-1].kids.append(part[9:].removesuffix("]]>"))
            continue
        tag, close, attrs = tag.lower(), m[1] or m[4], m[3] or m[6] or ""
        if close:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == tag:
                    del stack[k:]
                    break
                if stack[k].tag in ("article", "main", "table", "td", "th") and tag in ("p", "b", "i", "span", "a", "li", "em", "strong", "font", "u"):
                    break
            continue
        if tag in ("html", "body"):
            continue
        if tag in RAW:
            low = page.lower() if low is None else low
            end = low.find(f"</{tag}", at)
            node = Node(tag, attrs.strip(), True)
            node.kids.append(page[at:end] if end >= 0 else page[at:])
            stack[-1].kids.append(node)
            at = len(page) if end < 0 else (page.find(">", end) + 1 or len(page))
            continue
        if tag in _P_ENDS or tag in ("li", "dt", "dd", "td", "th", "tr", "option"):
            _close_implied(stack, tag)
        node = Node(tag, attrs.strip(), *_is_junk(tag, attrs))
        stack[-1].kids.append(node)
        if tag in MAIN:
            for own in stack:  # no class or id makes junk of what holds an article
                if own.hinted:
                    own.junk = own.hinted = False
        if tag not in VOID and not attrs.endswith("/"):
            stack.append(node)
    return root


_IMPLIED = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "td": ("td", "th"), "th": ("td", "th"), "tr": ("tr", "td", "th"), "option": ("option",)}
_HOLDERS = frozenset("ul ol dl table article main section div nav aside header footer body html form blockquote menu".split())


def _close_implied(stack: list[Node], tag: str) -> None:
    ends = _IMPLIED.get(tag, ())
    for k in range(len(stack) - 1, 0, -1):
        own = stack[k].tag
        if own == "p" or own in ends:
            del stack[k:]
            return
        if own in _HOLDERS:
            return


def _hash_subtrees(root: Node) -> None:
    """Give every node the hash of its subtree, and whether that holds an article or main element; deep trees need no recursion."""
    nodes = [root]
    for node in nodes:  # grows: every node comes after the one that holds it
        nodes.extend(kid for kid in node.kids if isinstance(kid, Node))
    for node in reversed(nodes):
        h, holds = hashlib.blake2b(digest_size=8), node.tag in MAIN
        h.update(f"<{node.tag} {node.attrs}>".encode("utf-8", "surrogatepass"))
        for kid in node.kids:
            if isinstance(kid, str):
                h.update(_SPACE.sub(" ", kid).encode("utf-8", "surrogatepass"))
            else:
                holds |= kid.holds
                h.update(kid.digest.to_bytes(8, "little", signed=True))
        node.digest, node.holds = int.from_bytes(h.digest(), "little", signed=True), holds


def _main_nodes(root: Node) -> list[Node]:
    """Outermost article and main elements that no furniture holds; articles inside main are the narrower choice."""
    found: list[Node] = []
    wider: set[int] = set()  # main elements with a narrower choice inside
    stack: list[tuple[Node, Node | None]] = [(root, None)]
    while stack:
        node, around = stack.pop()
        if node is not root and node.tag in MAIN:
            found.append(node)
            if around is not None:
                wider.add(id(around))
            if node.tag == "article":
                continue
            around = node
        stack.extend((kid, around) for kid in reversed(node.kids) if isinstance(kid, Node) and not kid.junk)
    return [node for node in found if id(node) not in wider]


class Outline:
    """Text blocks of a page and the block elements around them.

    ``blocks`` holds (text, number of the innermost element or -1, whether in an
    article or main element); element ``k`` has the subtree hash ``digest[k]``,
    lies in element ``parent[k]`` (or -1) and counts as ``inside`` those or not.
    """

    def __init__(self, roots: list[Node], main: set[int] | None):
        self.blocks: list[tuple[str, int, bool]] = []
        self.digest: list[int] = []
        self.parent: list[int] = []
        self.inside: list[bool] = []
        for root in roots:
            self._walk(root, main)

    def _walk(self, root: Node, main: set[int] | None) -> None:
        """Elements are numbered anew, without one around, in those whose id() is in ``main``; without ``main`` nothing is numbered."""
        held: list[str] = []

        def flush(element: int, inside: bool) -> None:
            text = _SPACE.sub(" ", entities.unescape("".join(held))).strip()
            held.clear()
            if text:
                self.blocks.append((text, element, inside))

        stack = [(iter(root.kids), -1, main is None, root.tag in BLOCKS)]
        while stack:
            kids, element, inside, block = stack[-1]
            kid = next(kids, None)
            if kid is None:
                if block:
                    flush(element, inside)
                stack.pop()
            elif isinstance(kid, str):
                held.append(kid)
            elif kid.junk:
                continue
            elif kid.tag in VOID:
                if kid.tag in BLOCKS:
                    flush(element, inside)
                held.append(" ")
            elif kid.tag not in BLOCKS:
                stack.append((iter(kid.kids), element, inside, False))
            else:
                flush(element, inside)
                if main is not None and id(kid) in main:
                    element, inside = -1, True
                elif main is not None and not (kid.holds and not inside):  # what surrounds the main text is no template
                    self.digest.append(kid.digest)
                    self.parent.append(element)
                    self.inside.append(inside)
                    element = len(self.digest) - 1
                stack.append((iter(kid.kids), element, inside, True))

    def keep(self, inside: bool) -> None:
        self.blocks = [x for x in self.blocks if x[2] == inside]

    def candidates(self, inside: bool) -> list[int]:
        """Distinct hashes of the elements, inside the main text or not, that hold a block."""
        used = [False] * len(self.digest)
        for _, k, _ in self.blocks:
            while k >= 0 and not used[k]:
                used[k] = True
                k = self.parent[k]
        return sorted({d for d, u, i in zip(self.digest, used, self.inside) if u and i == inside})


def page_text(page: str) -> str | None:
    """Text of a page's article or main elements, templates included; None if it has none."""
    main = _main_nodes(parse(page))
    return "\n".join(t for t, _, _ in Outline(main, None).blocks) if main else None


def page_outline(page: str) -> tuple[Outline, str | None, list[int], list[int]]:
    """(outline with the blocks that may be kept; hash of the article or main elements they lie in, if any; distinct template candidates there; those elsewhere).

    A page with article or main elements keeps their blocks only. Its
    candidates are the block elements in these and those that do not hold them.
    """
    root = parse(page)
    _hash_subtrees(root)
    main = _main_nodes(root)
    outline = Outline([root], {id(n) for n in main})
    within, around = outline.candidates(True), outline.candidates(False)
    outline.keep(bool(main))
    main_sha = hashlib.sha1(" ".join([str(n.digest) for n in main]).encode()).hexdigest() if main else None
    return outline, main_sha, within, around


def _pack(outline: Outline, main: bool, candidates: list[int]) -> bytes:
    """A page's record in a block file: its text blocks, each one's element, and the elements' parents and places among the page's candidates (or -1), compressed."""
    place = {digest: k for k, digest in enumerate(candidates)}
    numbers = [k for _, k, _ in outline.blocks], outline.parent, [place.get(digest, -1) for digest in outline.digest]
    text = "\n".join(t for t, _, _ in outline.blocks).encode("utf-8")
    return zlib.compress(b"".join((_HEAD.pack(main, len(outline.blocks), len(outline.parent)), *(np.array(n, "<i4").tobytes() for n in numbers), text)), 1)


def _unpack(record: bytes, gone: list[int]) -> str:
    """Text of a page without the candidates at the places that are gone."""
    data = zlib.decompress(record)
    main, blocks, elements = _HEAD.unpack_from(data)
    at = [_HEAD.size + 4 * n for n in (0, blocks, blocks + elements, blocks + 2 * elements)]
    text = data[at[3] :].decode("utf-8")
    if not gone:
        return text
    element, parent, place = (np.frombuffer(data[lo:hi], "<i4").tolist() for lo, hi in zip(at, at[1:]))
    return _kept_text(text, element, place, parent, gone, main)


_HEAD = struct.Struct("<?QQ")
_LONGS = pa.list_(pa.int64())
#: Columns of a page's candidates, and of the place of its record in the block files, with their kinds.
_CANDIDATES = {"page_id": ("long", pa.int64()), "url": ("string", pa.string()), "html_sha": ("string", pa.string()), "main_sha": ("string", pa.string()), "within": ("array<long>", _LONGS), "around": ("array<long>", _LONGS)}
_PLACE = {"file": ("string", pa.string()), "start": ("long", pa.int64()), "size": ("long", pa.int64())}


def _schema(kinds: dict) -> str:
    return ", ".join(f"{name} {kind}" for name, (kind, _) in kinds.items())


def _pages(pages: DataFrame) -> DataFrame:
    return pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"))


def _columns(b: pa.RecordBatch) -> Iterator[tuple]:
    return zip(*[b.column(c).to_pylist() for c in ("page_id", "url", "html")])


def _mapped(pages: DataFrame, kinds: dict, opened) -> DataFrame:
    """page_id, url, hash of the html and what a task's row function, from the context ``opened()``, makes of the page's outline."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with opened() as row:
            for b in batches:
                rows = [(page_id, url, hashlib.sha1(page.encode("utf-8")).hexdigest(), *row(*page_outline(page))) for page_id, url, page in _columns(b)]
                columns = zip(*rows) if rows else [()] * len(kinds)
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, (_, k) in zip(columns, kinds.values())], names=list(kinds))

    return _pages(pages).mapInArrow(run, _schema(kinds))


def outlines(pages: DataFrame) -> DataFrame:
    """Template candidates of every page."""
    return _mapped(pages, _CANDIDATES, lambda: nullcontext(lambda outline, *candidates: candidates))


def write_blocks(pages: DataFrame, folder: str | None = None) -> tuple[str, DataFrame]:
    """Parse every page once: (folder, index with the page's template candidates and the place of its record).

    The blocks of a page go into a record of the task's block file. A task
    writes under a name of its own; only places that the committed index
    lists count.
    """
    spark = pages.sparkSession
    folder = folder or scratch(spark, "blocks")

    @contextmanager
    def opened():
        fs, root = open_fs(folder)
        name, out, at = uuid.uuid4().hex, None, 0

        def row(outline, main_sha, within, around) -> tuple:
            nonlocal out, at
            if out is None:
                fs.create_dir(root, recursive=True)
                out = fs.open_output_stream(f"{root}/.{name}")
            record = _pack(outline, main_sha is not None, around if main_sha is None else within)
            out.write(record)
            at += len(record)
            return main_sha, within, around, name, at - len(record), len(record)

        yield row
        if out is not None:
            out.close()
            fs.move(f"{root}/.{name}", f"{root}/{name}")

    kinds = _CANDIDATES | _PLACE
    with small_batches(spark):
        _mapped(pages, kinds, opened).write.parquet(f"{folder}/index")
    return folder, spark.read.schema(_schema(kinds)).parquet(f"{folder}/index")


class _Records:
    """Records of the block files, fetched up to the end of a part at once."""

    def __init__(self, folder: str):
        self.fs, self.root = open_fs(folder)
        self.name = self.file = None
        self.start, self.data = 0, b""

    def get(self, name: str, start: int, size: int) -> bytes:
        if name != self.name:
            if self.file is not None:
                self.file.close()
            self.name, self.file, self.data = name, self.fs.open_input_file(f"{self.root}/{name}"), b""
        if not self.start <= start <= start + size <= self.start + len(self.data):
            self.start, self.data = start, self.file.read_at(max(size, PART_BYTES - start % PART_BYTES), start)
        record = self.data[start - self.start : start - self.start + size]
        if len(record) != size:
            raise ValueError("a block file ends inside a record")
        return record


def read_texts(folder: str, index: DataFrame, gone: DataFrame) -> DataFrame:
    """page_id, url and text of every row of the index, without the (file, start, place among the page's candidates) that are gone.

    Ids and places travel to the tasks that read the files' parts; texts do not.
    """
    part = F.floor(F.col("start") / PART_BYTES)
    rows = index.select("page_id", "url", *_PLACE, F.lit(None).cast("int").alias("place")).unionByName(gone.select("file", "start", "place"), allowMissingColumns=True)
    dealt = rows.repartition(read_tasks(index.select("file", part).distinct()), F.col("file"), part)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        records = _Records(folder)
        lost: list[int] = []  # candidates of the page whose row comes next
        for b in batches:
            found, held = [], 0
            for page_id, url, name, start, size, place in zip(*[b.column(c).to_pylist() for c in ("page_id", "url", *_PLACE, "place")]):
                if size is None:
                    lost.append(place)
                    continue
                found.append((page_id, url, _unpack(records.get(name, start, size), lost)))
                held += len(found[-1][2])
                lost = []
                if held > BATCH_BYTES:
                    yield _frame(found)
                    found, held = [], 0
            yield _frame(found)

    return dealt.sortWithinPartitions("file", "start", F.col("size").asc_nulls_first()).mapInArrow(run, "page_id long, url string, text string")


def _frame(rows: list[tuple]) -> pa.RecordBatch:
    columns = zip(*rows) if rows else [()] * 3
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, (pa.int64(), pa.string(), pa.string()))], names=["page_id", "url", "text"])


def _kept_text(text: str, element: list[int], place: list[int], parent: list[int], gone: list[int], main: bool) -> str:
    """The blocks outside of the subtrees that are gone; all of them if most of the text in article or main elements would go."""
    gone = set(gone)
    lost: list[bool] = []
    for k, p in zip(place, parent):  # an element comes after the one around it
        lost.append(k in gone or (p >= 0 and lost[p]))
    left = "\n".join(t for t, k in zip(text.split("\n"), element) if k < 0 or not lost[k])
    return text if main and 2 * len(left) < len(text) else left


def _host(url):
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1)), F.lit(""))


def template_subtrees(outline: DataFrame, min_pages: int = MIN_PAGES) -> DataFrame:
    """(host, main, subtree, n_pages): subtrees recurring on at least ``min_pages`` distinct pages of a host, and on a share of them.

    Subtrees in article or main elements (``main``) are counted apart from
    those elsewhere, once for each distinct content of these elements, the
    others once for each distinct page: copies of a page or story make no
    template. The shares are MAIN_SHARE and SHARE of the host's distinct
    contents and pages, so that a paragraph that few of them hold stays. Counts
    cover all pages and are summed before they are shuffled. Null urls share
    the empty host.
    """

    def distinct(rows: DataFrame, main: bool, content: str, subtrees: str) -> DataFrame:
        each = rows.groupBy(_host(F.col("url")).alias("host"), content).agg(F.first(subtrees).alias("subtrees"))
        return each.select("host", F.lit(main).alias("main"), "subtrees")

    each = distinct(outline.where("main_sha is not null"), True, "main_sha", "within").unionByName(distinct(outline, False, "html_sha", "around"))
    counts = each.select("host", "main", F.explode("subtrees").alias("subtree")).groupBy("host", "main", "subtree").agg(F.count(F.lit(1)).alias("n_pages")).where(F.col("n_pages") >= min_pages)
    needed = each.groupBy("host", "main").agg(F.ceil(F.count(F.lit(1)) * F.when(F.col("main"), MAIN_SHARE).otherwise(SHARE)).alias("needed"))
    return _often_enough(counts, needed, min_pages)


def _often_enough(counts: DataFrame, needed: DataFrame, min_pages: int) -> DataFrame:
    """The counts that reach what their host needs; hosts that need more than ``min_pages`` are broadcast below a counted bound."""
    needed = stored(needed.where(F.col("needed") > min_pages), "needed")
    found = counts.join(F.broadcast(needed) if needed.count() <= MOST_BROADCAST else needed, ["host", "main"], "left")
    return found.where("n_pages >= coalesce(needed, 0)").drop("needed")


def _in_template(found: DataFrame, template: DataFrame) -> DataFrame:
    """Rows of ``found`` whose (host, main, subtree) is in the template.

    Subtrees on very many pages would each meet in one task; there are few of them, and they are broadcast.
    """
    keys = ["host", "main", "subtree"]
    total = template.agg(F.coalesce(F.sum("n_pages"), F.lit(0))).head()[0]
    many = max(MANY_PAGES, total // MOST_BROADCAST)
    often, seldom = (template.where(c).select(*keys) for c in (F.col("n_pages") >= many, F.col("n_pages") < many))
    return found.join(F.broadcast(often), keys, "left_semi").unionByName(found.join(seldom, keys, "left_semi"))


def extract_main_text(pages: DataFrame, min_pages: int = MIN_PAGES) -> DataFrame:
    """page_id, url, text and n_chars of every row.

    A page's text is that of its article or main elements, or of the whole page
    if it has none, without the blocks in a subtree of the host's template. The
    outermost article or main element is never a template, and if most of the
    text in these would go, as in a story repeated on a host, all of it stays.
    Null or empty html gives empty text; repeated rows give repeated results;
    ids and urls may be null.
    """
    folder, index = write_blocks(pages)
    main = F.col("main_sha").isNotNull()
    found = index.select("file", "start", _host(F.col("url")).alias("host"), main.alias("main"), F.posexplode(F.when(main, F.col("within")).otherwise(F.col("around"))).alias("place", "subtree"))
    gone = _in_template(found, stored(template_subtrees(index, min_pages), "template"))
    return read_texts(folder, index, gone).withColumn("n_chars", F.length("text").cast("long"))
