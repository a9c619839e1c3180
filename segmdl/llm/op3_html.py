"""Main text of web pages by template deduction over the pages of a host.

Pages become streams of tokens: container tags with their path, and text chunks with theirs. Tokens of a host that occur equally often in
the same pages (one occurrence vector) form an equivalence class. Vectors are never built: two commutative sums of page hashes, weighted by the count,
stand for one, so a host may hold any share of all pages. A class that enough of the host's pages share is valid if its tokens stand in one order in all of them
and it nests: it lies in one and the same slot (between two neighbouring tokens) of one and the same outer class on every page. Valid classes, so nested, are the
template. Its texts go; what stands in its slots is a page's own data. Out of their class's order, template tokens count as data.

Of the slots' data the main text takes those inside the article (or main) element, or all where there is none, without navigation, headers, footers,
sidebars, notices, adverts, forms and reader comments, which elements, roles, and whole words of class and id name. Names never cost a page its article: html, body,
article and main are no noise by class, and where all of the article lies in an element with such a class, the class is overruled.
Nothing inside the article is ever taken for template, and a template never empties a page: what would be left empty is read by markup alone.
Pages whose text by markup is the same are one content and count once, however many copies a host has.

Null html is empty; a page without url belongs to a host of its own name; a host with fewer than least_pages contents has no template and is read by markup alone;
every page gives a row, copies too; broken markup is read on; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import html as entities
import re
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, clean_columns, marked, released

# What the names of elements say.
RAW = ("script", "style", "noscript", "template", "iframe", "svg", "textarea", "select", "object", "canvas", "math", "title")
SKIPPED = frozenset("nav footer header aside form head button dialog menu".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img input ins kbd label mark meter output picture q rp rt ruby s samp small span strike strong sub sup time tt u var wbr link meta source".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
NOISE = frozenset(
    "ad ads adv advert advertisement advertisements advertising adbox sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices alert popup modal newsletter subscribe "
    "signup login sidebar side widget widgets related recommended share sharing social breadcrumb breadcrumbs menu nav navbar navigation topbar masthead header footer pagination pager".split()
)
COMMENTS = frozenset("comment comments commentlist disqus respond replies".split())
#: In a name of several words these say that it speaks of something else: what an article has, its state or its own head.
ABOUT = frozenset("has with without no not is hide show hidden enabled disabled open closed on off active layout ready count by entry post article content story page wrapper container main".split())
ROLES = frozenset("navigation banner contentinfo complementary search form menu menubar alert dialog".split())

TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(?P<raw>" + "|".join(RAW) + r")\b(?:\"[^\"]*\"|'[^']*'|[^'\">])*>.*?(?:</(?P=raw)\s*>|\Z)|"
    r"<(?P<end>/?)(?P<name>[a-zA-Z][^\s>/]*)(?P<attrs>(?:\"[^\"]*\"|'[^']*'|[^'\">])*)>",
    re.I | re.S,
)
ATTR = re.compile(r"\b(class|id|role|hidden|aria-label)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)


HARD, SOFT = 2, 1


def named(value: str) -> int:
    """What a class or id says: HARD for reader comments, SOFT for other noise."""
    out = 0
    for word in value.split():
        parts = [x for x in re.split(r"[-_]+", word) if x]
        if len(parts) > 1 and not ABOUT.isdisjoint(parts) and not (parts[-1] in COMMENTS and parts[0] not in ("has", "with", "no", "without")):
            continue
        if parts and (parts[0] in COMMENTS or parts[-1] in COMMENTS):
            return HARD
        if parts and len(parts) < 4 and (parts[0] in NOISE or parts[-1] in NOISE):
            out = SOFT
    return out


def noise_of(name: str, attrs: str) -> int:
    """Whether an element is no part of the article: HARD by its name or role, SOFT by its class or id, 0 if neither."""
    if name in SKIPPED:
        return HARD
    out = 0
    if "=" in attrs and name not in ("html", "body"):
        for key, a, b, c in ATTR.findall(attrs):
            key, value = key.lower(), (a or b or c).lower()
            if key == "role" and value in ROLES:
                return HARD
            if key in ("class", "id"):
                out = max(out, named(value))
        if name in ("article", "main") and out == SOFT:
            out = 0
    return out


class Chunk(NamedTuple):
    """A text block: place in the stream, token, text, inside the article, noise: HARD, or SOFT inside the article, and SOFT round the article."""

    place: int
    token: int
    text: str
    main: bool
    noise: bool
    around: bool


class Page:
    """tags: (place, token) of containers; chunks: the text blocks."""

    def __init__(self, source: str):
        self.tags: list[tuple[int, int]] = []
        self.chunks: list[Chunk] = []
        stack: list[tuple[str, bool, bool, bool]] = []  # name, noise, noise by class round the article, in the article
        text: list[str] = []
        at = place = 0

        def flush() -> None:
            nonlocal place
            if text:
                words = " ".join(entities.unescape("".join(text)).split())
                text.clear()
                if words:
                    _, noise, around, main = stack[-1] if stack else ("", False, False, False)
                    path = "/".join(s[0] for s in stack)
                    self.chunks.append(Chunk(place, hashed(f"{path}|{words}"), words, main, noise, around))
                    place += 1

        for m in TOKEN.finditer(source):
            if m.start() > at:
                text.append(source[at : m.start()])
            at = m.end()
            name = m["name"]
            if not name:
                if m["raw"]:
                    text.append(" ") if m["raw"].lower() != "title" else flush()
                continue
            name = name.lower()
            if name == "br":
                text.append(" ")
            if name in INLINE or name == "br":
                continue
            flush()
            if m["end"]:
                for k in range(len(stack) - 1, -1, -1):
                    if stack[k][0] == name:
                        del stack[k:]
                        break
                continue
            if name in CLOSES_P and stack and stack[-1][0] == "p":
                stack.pop()
            if name in VOID or m["attrs"].endswith("/"):
                continue
            if name == "li" and stack and stack[-1][0] == "li":
                stack.pop()
            if name == "body":  # an unclosed head ends here
                while stack and stack[-1][0] not in ("html",):
                    stack.pop()
            _, noise, around, main = stack[-1] if stack else ("", False, False, False)
            new = noise_of(name, m["attrs"])
            # The article's own heading block is part of it; a site header is not.
            if name == "header" and main:
                new = 0
            if name in ("article", "main"):
                main = True
            stack.append((name, noise or new == HARD or (new == SOFT and main), around or (new == SOFT and not main), main))
            self.tags.append((place, hashed("<" + "/".join(s[0] for s in stack) + ">" + m["attrs"])))
            place += 1
        if at < len(source):
            tail = source[at:]
            text.append(tail[: tail.index("<")] if re.search(r"<[a-zA-Z/!][^>]*\Z", tail) else tail)
        flush()

    def by_markup(self) -> list[Chunk]:
        """The blocks of the article, or of the page where it has none, that markup does not name as noise."""
        rest = [c for c in self.chunks if not c.noise]
        rest = [c for c in rest if c.main] or rest
        return [c for c in rest if not c.around] or rest

    def main_text(self, template: dict[int, tuple[int, int]]) -> str:
        """template: text token -> its class and its rank in it."""
        last, out, marked = {}, [], self.by_markup()
        for c in marked:
            known = None if c.main else template.get(c.token)
            if known is not None and known[1] > last.get(known[0], -1):
                last[known[0]] = known[1]
                continue
            out.append(c.text)
        return " ".join(out or [c.text for c in marked])


def hashed(text: str) -> int:
    return int.from_bytes(hashlib.blake2b(text.encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little", signed=True)


def host_of(url) -> F.Column:
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1)), F.lit(""))


TOKENS = "host string, token long, kind int, pages long, places double, va long, vb long"


#: A token of a page: its hash, kind, count and first place.
ENTRY = np.dtype([("token", "<i8"), ("kind", "<i4"), ("n", "<i4"), ("place", "<i4")])


def contents(pages: DataFrame) -> DataFrame:
    """host, content, size and the tokens of each different content of a host, packed. Copies go in their task and as they are summed."""

    def run(batches):
        for batch in batches:
            held: dict = {}
            for host, source in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                page = Page(source)
                text = page.main_text({}).encode("utf-8", "surrogatepass")
                count: dict = {}
                for kind, tokens in ((0, page.tags), (1, page.chunks)):
                    for place, token, *_ in tokens:
                        x = count.setdefault((token, kind), [0, place])
                        x[0] += 1
                packed = np.array([(*k, *v) for k, v in count.items()], ENTRY).tobytes()
                key = host, int.from_bytes(hashlib.blake2b(text, digest_size=8).digest(), "little", signed=True)
                new = max(1, len(page.tags) + len(page.chunks)), packed
                held[key] = min(held.get(key, new), new)
            columns = zip(*((*k, *v) for k, v in held.items()), strict=True) if held else ([], [], [], [])
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.int64(), pa.int64(), pa.binary()), strict=True)], ["host", "content", "size", "tokens"])

    made = pages.select("host", "html").mapInArrow(released(run), "host string, content long, size long, tokens binary")
    # Copies may differ outside their text; the least one stands for all, whatever the order of rows.
    return made.groupBy("host", "content").agg(F.min(F.struct("size", "tokens")).alias("v")).select("host", "content", "v.size", "v.tokens")


def occurrence_vectors(made: DataFrame) -> DataFrame:
    """host, token, kind, contents that have it (as pages), mean place and the two sums that stand for the occurrence vector. Tasks add up what they hold."""

    def run(batches):
        for batch in batches:
            held: dict = {}
            for host, key, size, packed in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                entries = np.frombuffer(packed, ENTRY).tolist()
                entries.append((0, 2, 1, 0))  # the page itself
                for token, kind, n, place in entries:
                    mark = (key ^ n * 0x9E3779B97F4A7C15) * 0xBF58476D1CE4E5B9 & (1 << 64) - 1
                    x = held.setdefault((host, token, kind), [0, 0.0, 0, 0])
                    x[0] += 1
                    x[1] += place / size
                    x[2] += mark >> 34
                    x[3] += mark & (1 << 30) - 1
            rows = [(*k, *v) for k, v in held.items()]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.string(), pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.int64(), pa.int64()), strict=True)], [x.split()[0] for x in TOKENS.split(", ")])

    return made.mapInArrow(released(run), TOKENS).groupBy("host", "token", "kind").agg(F.sum("pages").alias("pages"), F.sum("places").alias("places"), F.sum("va").alias("va"), F.sum("vb").alias("vb"))


def classes(vectors: DataFrame, share: float = 0.5, least_pages: int = 3) -> DataFrame:
    """host, tokens: array of (cls, token, kind) of the classes of two tokens and more that enough different contents share. A token that half the
    contents have is one of at most twice an average page's tokens, which bounds the array."""
    sizes = vectors.where("kind = 2").select("host", F.col("pages").alias("all_pages"))
    seen = vectors.where("kind < 2").join(sizes, "host").where((F.col("pages") >= least_pages) & (F.col("pages") >= F.col("all_pages") * share))
    seen = seen.withColumn("cls", F.xxhash64("pages", "va", "vb"))
    many = seen.groupBy("host", "cls").agg(F.count("*").alias("n")).where("n > 1").select("host", "cls")
    return seen.join(many, ["host", "cls"]).groupBy("host").agg(F.collect_list(F.struct("cls", "token", "kind")).alias("tokens"))


def nesting(tokens: np.ndarray, of: dict) -> dict:
    """Of a page's tokens (by their first places): class -> how it stands there: its tokens' order, the class that it lies in, and in which slot of that;
    None if it crosses one. A class is open from its first token to its last."""
    order: dict = {}
    stream = []
    for token, kind, _, _ in np.sort(tokens, order=["place", "kind"]).tolist():
        cls = of.get((token, kind))
        if cls is not None:
            order.setdefault(cls, []).append((token, kind))
            stream.append(cls)
    passed, inside, broken = dict.fromkeys(order, 0), {}, set()
    opened: list = []
    for cls in stream:
        if cls in broken:
            continue
        if not passed[cls]:
            inside[cls] = (opened[-1], passed[opened[-1]]) if opened else (0, 0)
            opened.append(cls)
        while opened[-1] != cls:  # open within a slot that ends here
            broken.add(opened.pop())
        passed[cls] += 1
        if passed[cls] == len(order[cls]):
            opened.pop()
    return {c: None if c in broken else hashed(f"{order[c]}|{inside[c]}") for c in order}


def valid_classes(made: DataFrame, found: DataFrame) -> DataFrame:
    """host, template: array of (token, cls, rank) of the texts in classes that stand in one order and in one slot on all contents that have them."""

    def run(batches):
        cache: dict = {}
        for batch in batches:
            held: dict = {}
            for host, packed, tokens in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                if host not in cache:
                    if len(cache) > 1000:
                        cache.clear()
                    cache[host] = {(t["token"], t["kind"]): t["cls"] for t in tokens.as_py()}
                entries = np.frombuffer(packed, ENTRY)
                place = {(t, k): p for t, k, _, p in entries.tolist()} if host not in held else None
                signs = nesting(entries, cache[host])
                for cls, sign in signs.items():
                    x = held.setdefault(host, {}).setdefault(cls, [sign, sign, True, None])
                    x[0], x[1], x[2] = (x[0], x[1], False) if sign is None or x[0] is None else (min(x[0], sign), max(x[1], sign), x[2])
                    if x[3] is None and place is not None:
                        own = sorted((place[t], t[0]) for t, c in cache[host].items() if c == cls and t in place and t[1] == 1)
                        x[3] = [t for _, t in own]
            rows = [(h, c, *x) for h, each in held.items() for c, x in each.items()]
            if rows:
                kinds = (pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], ["host", "cls", "low", "high", "nested", "texts"])

    rows = made.select("host", "tokens").join(found.select("host", F.col("tokens").alias("known")), "host").select("host", "tokens", "known")
    seen = rows.mapInArrow(released(run), "host string, cls long, low long, high long, nested boolean, texts array<long>")
    # All contents show a valid class's tokens in the same order, so any task's list of its texts will do.
    seen = seen.groupBy("host", "cls").agg(F.min("low").alias("low"), F.max("high").alias("high"), F.min("nested").alias("nested"), F.max("texts").alias("texts"))
    valid = seen.where("nested and low = high and size(texts) > 0")
    entries = F.transform("texts", lambda t, k: F.struct(t.alias("token"), F.col("cls").alias("cls"), k.cast("int").alias("rank")))
    return valid.groupBy("host").agg(F.flatten(F.collect_list(entries)).alias("template"))


def main_texts(pages: DataFrame, share: float = 0.5, least_pages: int = 3) -> DataFrame:
    """page_id, url, text, n_chars of every row of pages (page_id, url, html)."""
    scratch = Scratch(pages.sparkSession, "html")
    p = clean_columns(pages, "page_id", "url", "html").select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"), host_of(F.col("url")).alias("host"))
    made = scratch.save(contents(p), "contents")
    found = scratch.save(classes(occurrence_vectors(made), share, least_pages), "classes")
    template = scratch.save(valid_classes(made, found), "templates")
    scratch.drop("contents", "classes")

    def run(batches):
        cache: dict = {}
        for batch in batches:
            out, n = [], []
            for host, source, known in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), batch.column(4), strict=True):
                if host not in cache:
                    if len(cache) > 1000:
                        cache.clear()
                    cache[host] = {t["token"]: (t["cls"], t["rank"]) for t in (known.as_py() or [])}
                out.append(Page(source).main_text(cache[host]))
                n.append(len(out[-1]))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.string()), pa.array(n, pa.int64())], ["page_id", "url", "text", "n_chars"])

    # Pages of hosts without template stay where they are.
    m = marked(p, F.xxhash64("host"), template.select(F.xxhash64("host").alias("h")))
    near = m.where("_hit").drop("_hit").join(template, "host", "left").select("page_id", "url", "host", "html", "template")
    rest = m.where("not _hit").select("page_id", "url", "host", "html", F.lit(None).cast(template.schema["template"].dataType).alias("template"))
    return rest.unionByName(near).mapInArrow(released(run), "page_id long, url string, text string, n_chars long")
