"""Main text of web pages by equivalence-class template deduction.

A page is a sequence of tokens: opening tags with their path of containers, and
text nodes with theirs. For every host, tokens that occur equally often in every
page (equal occurrence vectors) form a class; classes of two tokens or more that
occur in at least half of the host's pages (and in three) are frequent. Pages of a
host with the same text count once, so copied articles are no template. Occurrence
vectors are compared by a commutative digest, so they combine before the shuffle
and no host is ever gathered. A class is valid if its tokens lie on one nesting
order. Text nodes of valid classes are the template's own text; what stands
between template tokens are the slots.

On a host with a template, it decides: its own text is left out wherever it
stands, in articles too, and so are slots of mostly links outside articles; text
that fills slots is kept. Containers of menus, headers, footers, sidebars, notices,
adverts, forms or comments only speak for slots with the smaller part of the
host's filled text: a container with half of it or more is the page's body, whatever
its name. On a host without a template, a page's text consists of the blocks of
article or main containers where the page has them, else of all blocks that are
neither in such containers nor mostly links.

Defined results: null and empty pages have no text; a null address is a host of its
own; a host with fewer than three pages of different text has no template;
repeated rows get equal results; an empty table gives an empty result. Other
columns are ignored.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privnn.llm.common import settle

# a comment, a declaration or other markup without a name, or a tag with its attributes: quotes only open a value after "="
TAG = re.compile(
    r"""<!--(?>-?>|.*?(?:--!?>|\Z))|<[!?][^>]*>?|</(?![a-zA-Z])[^>]*>?"""
    r"""|<(/?)([a-zA-Z][^\s/>]*+)((?>[\s/]*+[^\s/>][^\s/>=]*+(?>\s*+=\s*+(?>"[^"]*"|'[^']*'|(?!["'])[^\s>]*+))?+)*+[\s/]*+)>""",
    re.DOTALL,
)
ATTRIBUTE = re.compile(r"""([^\s/>][^\s/>=]*)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]*)))?""")
READ = frozenset("class id role itemprop hidden aria-hidden".split())
DEEPEST = 512  # containers nested deeper count as their ancestor at this depth, as browsers do
# fixed values: elements by their place in the language
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript iframe noembed noframes textarea title".split())
DROPPED = frozenset("template svg object select datalist button canvas audio video".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var ruby rt rp".split())
OUTSIDE = frozenset("nav footer aside form head dialog menu".split()) | DROPPED
MAIN = frozenset("article main".split())
CLOSES_P = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
BOILER = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner sidebar sidenav menu nav navbar navigation breadcrumb breadcrumbs footer header masthead "
    "notice cookie cookies consent gdpr popup modal overlay newsletter subscribe subscription signup share sharing social comment comments disqus replies related recommended "
    "recommendations pagination pager widget login search toolbar copyright disclaimer".split()
)
MAIN_ROLES = frozenset("main article articlebody".split())


@dataclass
class Block:
    path: str
    marks: tuple[str, ...]  # paths of the containers around it that speak against it
    main: bool
    at: int  # tags before it
    text: list[str] = field(default_factory=list)
    link: int = 0
    size: int = 0


@dataclass
class Page:
    tags: list[str]  # paths of opening tags, in order
    blocks: list[Block]
    has_main: bool


def parse(source: str) -> Page:
    """One pass over a page; unclosed and crossing tags are repaired as browsers
    do for paragraphs, list items and cells, others close with their container."""
    stack: list[tuple[str, str, tuple, bool]] = [("", "", (), False)]  # tag, path, marks, main
    page = Page([], [], False)
    links = 0
    current: Block | None = None

    def close(names: frozenset | tuple, stop: frozenset | tuple) -> None:
        for k in range(len(stack) - 1, 0, -1):
            if stack[k][0] in names:
                del stack[k:]
                return
            if stack[k][0] in stop:
                return

    def put(text: str) -> None:
        nonlocal current
        if not text:
            return
        if current is None:
            if text.isspace():
                return
            _, path, marks, main = stack[-1]
            current = Block(path, marks, main, len(page.tags))
            page.blocks.append(current)
        current.text.append(text)
        n = len(text.strip())
        current.size += n
        if links:
            current.link += n

    at, size = 0, len(source)
    paths: dict[tuple[str, str, str], str] = {}
    for m in TAG.finditer(source):
        if m.start() < at:
            continue  # inside raw text
        if m.start() > at:
            put(html.unescape(source[at : m.start()]))
        at = m.end()
        tag = m[2]
        if tag is None:
            continue
        tag = tag.lower()
        if m[1]:
            if tag == "a":
                links = 0
            if tag in INLINE or tag in VOID:
                if tag == "br":
                    put(" ")
                continue
            current = None
            close((tag,), ())
            continue
        if tag in INLINE:
            if tag == "a":
                links = 1
            continue
        if tag == "br" or tag == "wbr":
            put(" " if tag == "br" else "")
            continue
        if tag in RAW:  # ends at its own end tag, else with the page
            end = _raw_end(tag).search(source, at)
            at = end.end() if end else size
            continue
        if tag in VOID:
            if tag == "hr":
                current = None
            continue
        current = None
        if tag in CLOSES_P:
            close(("p",), ("article", "main", "section", "div", "td", "th", "li", "body", "blockquote"))
        if tag == "li":
            close(("li",), ("ul", "ol", "menu"))
        elif tag in ("td", "th"):
            close(("td", "th"), ("tr", "table"))
        elif tag == "tr":
            close(("tr",), ("table", "tbody", "thead"))
        elif tag in ("dt", "dd"):
            close(("dt", "dd"), ("dl",))
        _, path, marks, main = stack[-1]
        first = ""
        names: set[str] = set()
        if m[3]:
            for key, *value in ATTRIBUTE.findall(m[3]):
                key, value = key.lower(), "".join(value).lower()
                if key not in READ:
                    continue
                if key == "hidden" or (key == "aria-hidden" and value == "true"):
                    names.add("hidden")
                elif key != "aria-hidden":
                    first = first or (value.split()[0] if key == "class" and value.split() else "")
                    names.update(re.split(r"[\s_-]+", value))
        is_main = tag in MAIN or bool(names & MAIN_ROLES)
        outside = tag in OUTSIDE or (tag == "header" and not main) or (bool(names & BOILER) and tag not in ("body", "html")) or "hidden" in names
        if len(stack) <= DEEPEST:
            path = paths.setdefault((path, tag, first), f"{path}/{short(tag)}" + (f".{short(first)}" if first else ""))
        if outside:
            marks = (*marks, path)
        main = main or (is_main and not marks)
        page.has_main |= main
        page.tags.append(path)
        stack.append((tag, path, marks, main))
        if tag == "plaintext":
            break
    if at < size:
        rest = source[at:]
        cut = rest.rfind("<")
        if cut >= 0 and re.match(r"<[/!a-zA-Z][^>]*\Z", rest[cut:]):
            rest = rest[:cut]  # a tag that the page's end cuts off
        put(html.unescape(rest))
    return page


@cache
def _raw_end(tag: str) -> re.Pattern:
    return re.compile(f"</{tag}(?=[\\s/>])[^>]*>?", re.IGNORECASE)


def short(name: str) -> str:
    """A name of a tag or class as a part of a path: no slash, long ones by a digest."""
    import xxhash

    return name.replace("/", "_").replace("\n", "_") if len(name) <= 40 else "~" + xxhash.xxh3_128_hexdigest(name)


def clean(block: Block) -> str:
    return " ".join("".join(block.text).split())


def host_of(url: str | None) -> str:
    m = re.match(r"[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", url or "")
    return m[1].rpartition("@")[2].lower() if m else ""


def text_token(block: Block) -> str:
    import xxhash

    return f"{block.path}\n{xxhash.xxh64_hexdigest(clean(block))}"


class Template:
    """What a host's template decides: slots are (path, chars, links) of the
    frequent slots, texts its own text nodes with their chars."""

    def __init__(self, slots: list[dict], texts: list[dict]) -> None:
        self.texts = {t["token"] for t in texts}
        self.links = {s["token"]: 2 * s["links"] > s["chars"] for s in slots}
        own: dict[str, int] = {}
        for t in texts:
            path = t["token"].partition("\n")[0]
            own[path] = own.get(path, 0) + t["chars"]
        filled: dict[str, int] = {}
        for s in slots:
            path, chars = s["token"], 0 if self.links[s["token"]] else s["chars"] - own.get(s["token"], 0)
            while True:
                filled[path] = filled.get(path, 0) + chars
                if not path:
                    break
                path = path.rpartition("/")[0]
        self.bodies = {p for p, n in filled.items() if 2 * n >= filled[""] > 0}

    def keeps(self, block: Block) -> bool:
        if text_token(block) in self.texts or any(m not in self.bodies for m in block.marks):
            return False
        return block.main or not self.links.get(block.path, 2 * block.link > block.size)


def page_text(page: Page, template: Template | None) -> str:
    parts = []
    for b in page.blocks:
        if template:
            keep = template.keeps(b)
        else:
            keep = not b.marks and (b.main or not (page.has_main or 2 * b.link > b.size))
        if keep and (text := clean(b)):
            parts.append(text)
    return "\n\n".join(parts)


TOKENS = "array<struct<kind:int,token:string,n:long,place:double,chars:long,links:long>>"


def _page_tokens(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(host, html) -> (host, number, tokens), number by the page's text; kind 0
    the page itself, 1 a tag's path, 2 a slot's path, 3 a text node."""
    import xxhash

    fields = [("kind", pa.int32()), ("token", pa.string()), ("n", pa.int64()), ("place", pa.float64()), ("chars", pa.int64()), ("links", pa.int64())]
    for batch in batches:
        numbers, tokens = [], []
        for source in batch.column(1):
            page = parse(source.as_py() or "")
            said = xxhash.xxh64()
            size = max(1, len(page.tags))
            sums: dict[tuple[int, str], list] = {(0, ""): [1, 0.0, 0, 0]}

            def add(kind: int, token: str, place: float = 0.0, chars: int = 0, links: int = 0) -> None:
                have = sums.setdefault((kind, token), [0, place, 0, 0])
                have[0] += 1
                have[2] += chars
                have[3] += links

            for k, path in enumerate(page.tags):
                add(1, path, k / size)
            for b in page.blocks:
                said.update(clean(b) + "\n")
                add(2, b.path, 0.0, b.size, b.link)
                add(3, text_token(b), b.at / size, b.size)
            numbers.append(said.intdigest() - (1 << 63))
            tokens.append([dict(zip((f[0] for f in fields), (*key, *row), strict=True)) for key, row in sums.items()])
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(numbers, pa.int64()), pa.array(tokens, pa.list_(pa.struct(fields)))], names=["host", "number", "tokens"])


def templates(pages: DataFrame, support: float = 0.5, least: int = 3) -> DataFrame:
    """(host, html) -> (host, slots, texts): for each host with a template its
    frequent slots, and the text nodes of its valid frequent classes."""
    read = pages.select("host", "html").mapInArrow(_page_tokens, f"host string, number long, tokens {TOKENS}")
    once = read.groupBy("host", "number").agg(F.min("tokens").alias("tokens"))  # pages with the same text are one page of a template
    tokens = once.select("host", "number", F.inline("tokens"))
    sums = tokens.groupBy("host", "kind", "token").agg(F.bit_xor(F.xxhash64("number", "n")).alias("vector"), F.count("*").alias("pages"), F.sum("n").alias("total"), *[F.sum(c).alias(c) for c in ("place", "chars", "links")]).where(F.col("pages") >= least)
    sums = settle(sums, "tokens")
    hosts = sums.where("kind = 0").select("host", F.col("pages").alias("all"))
    frequent = sums.where("kind > 0").join(hosts, "host").where(F.col("pages") >= support * F.col("all"))
    path = F.when(F.col("kind") == 1, F.col("token")).otherwise(F.concat(F.substring_index("token", "\n", 1), F.lit("/#")))
    member = F.struct((F.col("place") / F.col("pages")).alias("place"), path.alias("path"), "kind", "token", "chars")
    classes = (
        frequent.where("kind in (1, 3)")
        .groupBy("host", "vector", "pages", "total")
        .agg(F.array_sort(F.collect_list(member)).alias("members"))
        .where("size(members) >= 2")
        # valid: in page order no member closes a container that a later one needs, so each later one is below or beside an earlier one
        .withColumn("valid", F.forall(F.sequence(F.lit(1), F.size("members")), lambda i: (i == 1) | F.exists(F.slice("members", 1, i - 1), lambda e: F.startswith(F.get("members", i - 1)["path"], F.regexp_replace(e["path"], "/[^/]*$", "")))))
        .where("valid")
    )
    own = classes.select("host", F.transform(F.filter("members", lambda m: m["kind"] == 3), lambda m: F.struct(m["token"].alias("token"), m["chars"].alias("chars"))).alias("t"))
    texts = own.groupBy("host").agg(F.flatten(F.collect_list("t")).alias("texts"))
    slots = frequent.where("kind = 2").groupBy("host").agg(F.collect_list(F.struct("token", "chars", "links")).alias("slots"))
    return texts.join(slots, "host")


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """-> (page_id, url, text, n_chars)"""
    host = F.lower(F.regexp_extract(F.coalesce(F.col(url_col).cast("string"), F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#]*)", 1))
    rows = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).cast("string").alias("url"), host.alias("host"), F.col(html_col).cast("string").alias("html"))
    found = settle(templates(rows), "templates")
    slots = found.select("host", F.to_json(F.struct("slots", "texts")).alias("template"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import json

        cache: dict[str | None, Template | None] = {None: None}
        for batch in batches:
            texts = []
            for source, template in zip(batch.column(2), batch.column(3), strict=True):
                key = template.as_py()
                if key not in cache:
                    if len(cache) > 1000:
                        cache.clear()
                        cache[None] = None
                    cache[key] = Template(**json.loads(key))
                texts.append(page_text(parse(source.as_py() or ""), cache[key]))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    joined = rows.join(slots, "host", "left").select("page_id", "url", "html", "template")
    return joined.mapInArrow(run, "page_id long, url string, text string, n_chars long")


def op5_html_extraction(spark, sf_dir: str) -> DataFrame:
    return extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))
