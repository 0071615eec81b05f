"""Main text of web pages by deduction of templates from equivalence classes (operator 8).

Tokens of a page are its containers (by path of tags and labels) and its blocks of text. Over the pages of a host, tokens with the
same occurrence vector form an equivalence class; the vector is summed up as an exclusive or over pages of a hash of page and count,
so that the pages of a host never meet in one task. Classes that occur on enough of a host's pages are its template: containers
that always stand there nest into its frame, text that always stands in the same container is boilerplate. What lies between is the
slots. From the root of the frame the way goes down into the container that occurs once a page and holds more than half of the text that
varies; it ends at the slot of the main text. An article or main element on that way is preferred. Boilerplate of the slot goes, and so does what is
menu, notice, advert, form or comment by tag, role or label; a page without the slot has its article or main elements.

Defined results: null, empty or contentless html has an empty text; a host with few pages has no template, then tags and labels alone
decide; pages without url share one host; page ids need not be unique; an empty table gives an empty result; repeated rows get equal results and count
once in the template; further columns of the input are ignored. Of containers with equally much text the one with the larger path is taken. A very
long or broken page is read in time in proportion to its length: a quote without a partner is a character like others.
"""

from __future__ import annotations

import hashlib
import html as entities
import re
from collections import Counter
from collections.abc import Iterator
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.llm.common import Kept, byte_size, lean, slices

COMMENT = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*+(?:>|\Z)", re.DOTALL)
NAME = re.compile(r"<(/?)([A-Za-z][^\s/>]*+)")
ATTRIBUTES = re.compile(r"""(?:[^>"']++|"[^"]*+"|'[^']*+')*+""")
ATTRIBUTE = re.compile(r"""(class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.IGNORECASE)
# fixed values: element names
RAW = {"script", "style", "noscript", "template", "textarea", "title", "iframe", "xmp"}
CONTAINERS = {"html", "head", "body", "div", "section", "article", "main", "nav", "header", "footer", "aside", "form", "ul", "ol", "dl", "table", "figure", "details", "dialog", "fieldset", "center", "menu", "svg", "button", "select"}
BLOCKS = {"p", "h1", "h2", "h3", "h4", "h5", "h6", "li", "td", "th", "tr", "dt", "dd", "blockquote", "pre", "br", "hr", "figcaption", "address", "option", "caption", "summary", "legend", "tbody", "thead", "tfoot"} | CONTAINERS
LEFT_OUT = {"head", "nav", "footer", "aside", "form", "dialog", "menu", "svg", "button", "select", "fieldset"}
LEFT_ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "dialog", "alert", "alertdialog", "menu", "menubar"}
LEFT_LABELS = {"ad", "ads", "advert", "advertisement", "adverts", "sponsor", "sponsored", "banner", "sidebar", "menu", "nav", "navbar", "navigation", "breadcrumb", "breadcrumbs", "cookie", "cookies", "consent", "gdpr", "notice", "popup", "modal", "newsletter", "subscribe", "share", "sharing", "social", "related", "comments", "comment", "footer", "promo", "disqus", "respond", "widget", "login", "signup"}
#: A token is of the template if it occurs on at least so many pages of its host, and on this share of them.
LEAST_PAGES, SHARE = 3, 0.5
BROADCAST_BYTES = 32 << 20
SALTS = 64


def longer(path: str, label: str) -> str:
    out = f"{path}/{label}"
    return out if len(out) < 160 else hashlib.blake2b(out.encode(), digest_size=12).hexdigest()


class Tags:
    """The tags of a page from the left, each character looked at a bounded number of times."""

    def __init__(self, html: str):
        self.html = html

    def __call__(self, at: int) -> tuple[int, int, str, bool, str] | None:
        """(start, end, name, closing, attributes) of the next tag; comments and the like have no name."""
        html = self.html
        while (start := html.find("<", at)) >= 0:
            if m := COMMENT.match(html, start):
                return start, m.end(), "", False, ""
            if m := NAME.match(html, start):
                end = self.end_of(m.end())
                return start, min(end + 1, len(html)), m[2].lower(), bool(m[1]), html[m.end() : end]
            at = start + 1
        return None

    def end_of(self, at: int) -> int:
        html = self.html
        while True:
            at = ATTRIBUTES.match(html, at).end()
            # a quote here has no partner and is a character like others
            if at >= len(html) or html[at] == ">":
                return at
            at += 1


class Block(NamedTuple):
    path: str
    main: bool  # inside an article or main
    left: bool  # left out by tag, role or label
    text: str
    inside: bool  # inside the slot


class Page(NamedTuple):
    blocks: list[Block]  # in page order
    seen: Counter  # how often each container path occurs
    frame: dict[str, tuple[str, bool]]  # its parent, and whether it lies in an article or main
    size: Counter  # characters within it that are not left out


class Open:
    """A container that is not closed yet."""

    __slots__ = ("name", "path", "main", "left", "inside", "size")

    def __init__(self, name: str, path: str, main: bool, left: bool, inside: bool):
        self.name, self.path, self.main, self.left, self.inside, self.size = name, path, main, left, inside, 0


def parsed(html: str, slot: str | None = None) -> Page:
    out = Page([], Counter(), {}, Counter())
    stack, names = [Open("", "", False, False, False)], Counter()
    words: list[str] = []

    def flush() -> None:
        if words:
            text = " ".join("".join(words).split())
            words.clear()
            if text:
                top = stack[-1]
                out.blocks.append(Block(top.path, top.main, top.left, text, top.inside))
                if not top.left:
                    top.size += len(text)

    def close() -> None:
        done = stack.pop()
        names[done.name] -= 1
        if done.size:
            out.size[done.path] += done.size
            if stack:
                stack[-1].size += done.size

    at, tags = 0, Tags(html)
    while at < len(html):
        found = tags(at)
        if found is None:
            words.append(entities.unescape(html[at:]))
            break
        start, end, name, closing, attributes = found
        if start > at:
            words.append(entities.unescape(html[at:start]))
        at = end
        if not name:
            continue
        if name in RAW and not closing:
            ending = re.compile(f"</{re.escape(name)}", re.IGNORECASE).search(html, at)
            stop = html.find(">", ending.end()) if ending else -1
            at = stop + 1 if stop >= 0 else len(html)
            continue
        if name not in BLOCKS:
            continue
        flush()
        if name not in CONTAINERS:
            continue
        if closing:
            if names[name]:
                while stack[-1].name != name:
                    close()
                close()
            continue
        given = {k.lower(): v.strip("\"'").lower() for k, v in ATTRIBUTE.findall(attributes)} if "=" in attributes else {}
        label = name + "".join(f"#{x}" for x in given.get("id", "").split()) + "".join(f".{x}" for x in sorted(given.get("class", "").split()))
        top = stack[-1]
        marks = set(re.split(r"[\s_-]+", f"{given.get('class', '')} {given.get('id', '')}"))
        main, left = top.main or name in ("article", "main"), top.left
        own = name in LEFT_OUT or given.get("role") in LEFT_ROLES or bool(marks & LEFT_LABELS) or name == "header" and not top.main
        if name in ("article", "main") and not top.main and not marks & LEFT_LABELS:
            left = left and not any(names[x] for x in ("head", "nav", "header"))  # those were not closed
        where = longer(top.path, label)
        out.seen[where] += 1
        out.frame[where] = top.path, main
        if attributes.rstrip().endswith("/"):
            continue
        stack.append(Open(name, where, main, left or own, top.inside or where == slot))
        names[name] += 1
    flush()
    while stack:
        close()
    return out


def text_token(block: Block) -> str:
    return "=" + hashlib.blake2b(f"{block.path}\n{block.text}".encode(), digest_size=12).hexdigest()


def content_key(texts: list[str]) -> int:
    return int.from_bytes(hashlib.blake2b("\n".join(texts).encode(), digest_size=8).digest(), signed=True)


def page_tokens(html: str) -> list[tuple[int, str, str | None, bool, int, int]]:
    """(key of the content, token, container around it, in an article or main, occurrences, characters within it that are not left out).

    Copies and mirrors of a page have the same key. Texts of an article or main have the key of what is in there, so that they are the same
    on pages that differ around it. The tokens "" and "=" stand for the two contents; a page without text has no token.
    """
    page = parsed(html)
    kept = [b for b in page.blocks if not b.left]
    if not kept:
        return []
    inside = [b.text for b in kept if b.main]
    key, inner_key = content_key([b.text for b in kept]), content_key(inside)
    texts: Counter = Counter()
    where: dict[str, Block] = {}
    for block in kept:
        token = text_token(block)
        texts[token] += 1
        where[token] = block
    out = [(key, "", None, False, 1, page.size[""]), *((key, path, *page.frame[path], n, page.size[path]) for path, n in page.seen.items())]
    out += [(inner_key if b.main else key, t, b.path, b.main, texts[t], texts[t] * len(b.text)) for t, b in where.items()]
    return [*out, (inner_key, "=", None, True, 1, 0)] if inside else out


def choose_slot(containers: list[dict], texts: list[dict]) -> str | None:
    """The container of a host's frame that holds the text that varies; ``containers`` and ``texts`` are the tokens of its template."""
    known = {c["token"]: c for c in containers}
    varying = {path: c["size"] for path, c in known.items()}
    for t in texts:
        path = t["parent"]
        while path in known:
            varying[path] -= t["size"]
            path = known[path]["parent"]
    inner: dict[str, list[str]] = {}
    for path, c in known.items():
        # what occurs several times on a page is a list, not a slot, if it is no article
        if c["parent"] is not None and (c["n"] == c["pages"] or c["main"]):
            inner.setdefault(c["parent"], []).append(path)
    way = [""]
    while inner.get(way[-1]):
        widest = max(inner[way[-1]], key=lambda path: (varying[path], known[path]["main"], path))
        if 2 * varying[widest] <= varying[way[-1]]:
            break
        way.append(widest)
    # all of the outermost article or main on the way
    return next((path for path in way if known.get(path, {}).get("main")), way[-1] or None)


def main_text(html: str, slot: str | None, boilerplate: frozenset) -> str:
    kept = [b for b in parsed(html, slot).blocks if not b.left]
    inside = slot and [b for b in kept if b.inside] or [b for b in kept if b.main] or kept
    # a page that is nothing but repeated text is itself what the host repeats
    return " ".join(b.text for b in [b for b in inside if text_token(b) not in boilerplate] or inside)


def host_templates(kept: Kept, pages: DataFrame) -> DataFrame:
    """(host, slot, boilerplate) of each host whose pages have a template; ``pages`` has host and html.

    Pages of a host with the same main content are one page, so what they share is no template.
    """
    types = {"host": pa.string(), "page": pa.int64(), "token": pa.string(), "parent": pa.string(), "main": pa.bool_(), "n": pa.int64(), "size": pa.int64()}

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, 1, 2 << 20):
                rows = [(host, *token) for host, html in zip(*(c.to_pylist() for c in part.columns), strict=True) for token in page_tokens(html or "")]
                columns = list(zip(*rows, strict=True)) or [()] * len(types)
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types.values(), strict=True)], list(types))

    tokens = pages.select("host", "html").mapInArrow(run, "host string, page long, token string, parent string, main boolean, n long, size long")
    once = tokens.groupBy("host", "token", "page").agg(F.max(F.struct("n", "size", "parent", "main")).alias("t")).select("host", "token", "page", "t.*")
    # the vector of a token: which pages have it, and how often
    vectors = once.groupBy("host", "token").agg(F.bit_xor(F.xxhash64("page", "n")).alias("vector"), F.count(F.lit(1)).alias("pages"), F.sum("n").alias("n"), F.sum("size").alias("size"), F.first("parent").alias("parent"), F.first("main").alias("main"))
    vectors = kept.put(vectors.filter(F.col("pages") >= LEAST_PAGES), "vectors")
    inner = F.col("main") & F.col("token").startswith("=")
    vectors = vectors.withColumn("inner", inner)
    total = vectors.filter("token in ('', '=')").select("host", "inner", F.col("pages").alias("all_pages"))
    # equivalence classes of containers and texts; all tokens of a class are on the same pages, so it is valid or not as a whole.
    # Tokens of valid classes are on half of a host's pages: they are no more than twice those of a mean page
    token = F.struct("token", "parent", "main", "n", "pages", "size")
    frequent = vectors.filter("token != '='").join(total, ["host", "inner"]).filter(F.col("pages") >= SHARE * F.col("all_pages"))
    valid = frequent.groupBy("host", "inner", "vector").agg(F.collect_list(token).alias("tokens"))

    @lean
    def frames(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            slots, texts = [], []
            for found in batch.column(1).to_pylist():
                texts.append([t for t in found if t["token"].startswith("=")])
                slots.append(choose_slot([t for t in found if not t["token"].startswith("=")], texts[-1]))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(slots, pa.string()), pa.array([[t["token"] for t in x] for x in texts], pa.list_(pa.string()))], ["host", "slot", "boilerplate"])

    hosts = valid.groupBy("host").agg(F.flatten(F.collect_list("tokens")).alias("tokens"))
    return kept.put(hosts.mapInArrow(frames, "host string, slot string, boilerplate array<string>"), "templates")


def extract_main_text(spark: SparkSession, pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(id, url, text, n_chars) of every row."""
    kept = Kept(spark)
    host = F.coalesce(F.lower(F.regexp_extract(F.col(url_col), r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)), F.lit(""))
    known = pages.select(F.col(id_col).alias("id"), F.col(url_col).alias("url"), host.alias("host"), F.col(html_col).alias("html"))
    templates = host_templates(kept, known.select("host", "html"))
    kind = pages.schema[id_col].dataType.simpleString()
    schema = f"id {kind}, url string, text string, n_chars long"

    def extracted(part: pa.RecordBatch, templates: list[tuple[str | None, frozenset]], html: int) -> pa.RecordBatch:
        out = [main_text(h or "", *t) for h, t in zip(part.column(html).to_pylist(), templates, strict=True)]
        return pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(out, pa.string()), pa.array(map(len, out), pa.int64())], ["id", "url", "text", "n_chars"])

    if byte_size(templates) <= BROADCAST_BYTES:
        shared = spark.sparkContext.broadcast({r.host: (r.slot, frozenset(r.boilerplate)) for r in templates.collect()})

        @lean
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            known_hosts = shared.value
            for batch in batches:
                for part in slices(batch, 3, 2 << 20):
                    yield extracted(part, [known_hosts.get(h, (None, frozenset())) for h in part.column(2).to_pylist()], 3)

        return known.select("id", "url", "host", "html").mapInArrow(run, schema).withColumnRenamed("id", id_col)

    # a host may hold a large part of all pages: its rows are dealt over salts
    salt = F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt")
    salted = known.withColumn("salt", F.pmod(F.xxhash64("id", "html"), F.lit(SALTS)).cast("int"))
    joined = salted.join(templates.select("host", "slot", "boilerplate", salt), ["host", "salt"], "left").select("id", "url", "slot", "boilerplate", "html")

    @lean
    def joined_run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, 4, 2 << 20):
                yield extracted(part, [(s, frozenset(t or ())) for s, t in zip(part.column(2).to_pylist(), part.column(3).to_pylist(), strict=True)], 4)

    return joined.mapInArrow(joined_run, schema).withColumnRenamed("id", id_col)
