"""Main text of web pages by templates that same-host pages share.

Tokens are element paths and the texts at them, in articles too. Tokens of a host with one occurrence vector (in which pages,
how often) are an equivalence class. A class is valid if it holds in most different pages of the host, has several tokens,
keeps their order on every page and nests with the other classes. Valid classes are the host's template: their texts are
constants, and what varies at a path between two of their tokens is a slot. Words of class and id names only label slots:
those that are mostly menus, notices, adverts, forms, comments and the like are dropped; the rest is the main text.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import write_table
from .urls import split_url

MARKUP = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|noscript|template|textarea|title|iframe|svg|math|object|select)\b(?>[^>\"']|\"[^\"]*\"|'[^']*')*+>.*?(?:</\1\s*>|\Z)"
    r"|<(/?)([a-zA-Z][^\s/>]*)((?>[^>\"']|\"[^\"]*\"|'[^']*')*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)>|<[!?/][^>]*>",
    re.S | re.I,
)
ATTRIBUTE = re.compile(r"\b(class|id|role|hidden|aria-hidden)\b(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I)

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead tr ul".split()
)
#: An element of the key closes open elements of the value, up to the nearest that contains such elements.
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "tbody": {"thead", "tbody", "tr", "td", "th"}, "tfoot": {"tbody", "tr", "td", "th"}, "option": {"option"}}
HOLDERS = frozenset("ul ol menu dl table tbody thead tfoot select article section div body html main".split())

#: Elements, words of class and id names, and roles that mark what is not main text.
DROPPED_TAGS = frozenset("nav footer aside form button dialog menu".split())
DROPPED_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner nav navbar navigation menu submenu breadcrumb breadcrumbs sidebar footer masthead cookie cookies consent notice notices gdpr popup modal overlay newsletter subscribe signup login social share sharing related recommended comment comments commentlist disqus respond reply replies widget widgets pagination pager toolbar copyright disclaimer".split()
)
DROPPED_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())

#: A class is valid if it holds in this share of a host's different pages, in as many pages at least, and has as many tokens.
SUPPORT, LEAST_PAGES, LEAST_TOKENS = 0.5, 3, 2
#: Template rows up to which they are broadcast; beyond, pages meet them by host and salt.
BROADCAST_ROWS, SALTS = 200_000, 32


@dataclass
class Block:
    path: str
    text: str
    main: int
    """0 outside, 1 in a main element, 2 in an article."""
    dropped: int
    """0 not, 1 by its label, 2 hidden or in the head."""
    linked: int
    """Characters inside links."""


@dataclass
class _Open:
    tag: str
    path: str
    main: int
    dropped: int
    link: bool
    parts: list = field(default_factory=list)


def _marked(tag: str, attributes: str, main: int) -> tuple[str, int, bool]:
    """(class words for the path, how it is dropped, whether its role is main). In an article ids say nothing, and a class name only if all its words do."""
    found: dict[str, str] = {}
    if attributes and not attributes.isspace():
        for m in ATTRIBUTE.finditer(attributes):
            found.setdefault(m[1].lower(), m[2] or m[3] or m[4] or "")
    split = lambda names: re.split(r"[^a-z0-9]+", re.sub(r"([a-z])([A-Z])", r"\1 \2", names).lower())
    roles = found.get("role", "").lower().split()
    if ("hidden" in found and tag != "body") or found.get("aria-hidden", "").lower() == "true":
        dropped = 2
    elif tag == "article":
        dropped = int(not {"comment", "comments", "reply", "replies", "ad", "ads", "advert", "related", "promo", "teaser"}.isdisjoint(split(found.get("class", ""))))
    elif main == 2:
        dropped = int(any(DROPPED_WORDS.issuperset(filter(None, split(name))) for name in found.get("class", "").split()))
    else:
        dropped = int(tag not in ("html", "body", "main") and bool(found) and not DROPPED_WORDS.isdisjoint(split(f"{found.get('class', '')} {found.get('id', '')}")))
    if not dropped:
        dropped = int(tag in DROPPED_TAGS or (tag == "header" and not main) or not DROPPED_ROLES.isdisjoint(roles))
    return found.get("class", "").strip().lower(), dropped, "main" in roles


def blocks(source: str) -> list[Block]:
    """The text blocks of a page in order; white space is one space, character references are decoded."""
    out: list[Block] = []
    stack = [_Open("", "", 0, 0, False)]
    held: list[str] = []
    linked = 0

    def flush() -> None:
        nonlocal linked
        if held:
            text = " ".join(html.unescape("".join(held)).split())
            held.clear()
            if text:
                top = stack[-1]
                out.append(Block(top.path, text, top.main, top.dropped, min(linked, len(text))))
        linked = 0

    def pop(to: int) -> None:
        del stack[to:]

    at = 0
    for m in MARKUP.finditer(source):
        if m.start() > at:
            piece = source[at : m.start()]
            held.append(piece)
            if stack[-1].link:
                linked += len(piece.strip())
        at = m.end()
        tag = (m[3] or m[6] or "").lower()
        if not tag:
            if m[1] and m[1].lower() in BLOCKS:
                flush()
            continue
        if m[2] or m[5]:  # an end tag
            if tag in BLOCKS:
                flush()
            k = next((i for i in range(len(stack) - 1, 0, -1) if stack[i].tag == tag), 0)
            if k and (tag in BLOCKS or not any(x.tag in BLOCKS for x in stack[k + 1 :])):
                pop(k)
            continue
        if tag in VOID:
            if tag in BLOCKS:
                flush()
            else:
                held.append(" " if tag == "br" else "")
            continue
        if tag in BLOCKS:
            flush()
            if tag != "p" or stack[-1].tag != "":
                k = next((i for i in range(len(stack) - 1, 0, -1) if stack[i].tag == "p" or stack[i].tag in HOLDERS), 0)
                if k and stack[k].tag == "p":
                    pop(k)
            if tag in CLOSES:
                k = next((i for i in range(len(stack) - 1, 0, -1) if stack[i].tag in CLOSES[tag] or stack[i].tag in HOLDERS - CLOSES[tag]), 0)
                while k and stack[k].tag in CLOSES[tag]:
                    pop(k)
                    k = next((i for i in range(len(stack) - 1, 0, -1) if stack[i].tag in CLOSES[tag] or stack[i].tag in HOLDERS - CLOSES[tag]), 0)
            if tag in ("h1", "h2", "h3", "h4", "h5", "h6") and stack[-1].tag in ("h1", "h2", "h3", "h4", "h5", "h6"):
                pop(len(stack) - 1)
            if tag == "body":
                k = next((i for i in range(len(stack)) if stack[i].tag == "head"), 0)
                if k:
                    pop(k)
        up = stack[-1]
        words, dropped, main_role = _marked(tag, m[4] or m[7] or "", up.main)
        if tag == "head":
            dropped = 2
        main = 2 if tag == "article" and not dropped else max(up.main, 1 if tag == "main" or main_role else 0)
        path = up.path if tag not in BLOCKS else f"{up.path}/{tag}.{words}" if words else f"{up.path}/{tag}"
        if not m[0].endswith("/>") or tag in BLOCKS or tag == "a":
            stack.append(_Open(tag, path, main, max(dropped, up.dropped), up.link or tag == "a"))
    if at < len(source):
        held.append(source[at:])
    flush()
    return out


def number(*parts: str) -> int:
    """A signed 64-bit hash."""
    h = xxhash.xxh64_intdigest("\0".join(parts).encode())
    return h - (1 << 64) if h >> 63 else h


class Template:
    """A host's valid classes, from tokens (token, class, pages), and the labels of slots (slot, marked, linked).

    Of two classes that do not nest, the one with more pages, then more tokens, stays.
    """

    def __init__(self, tokens=(), clashes=(), slots=()):
        size, pages = Counter(c for _, c, _ in tokens), {c: n for _, c, n in tokens}
        apart: dict[int, set[int]] = {}
        for a, b in clashes:
            apart.setdefault(a, set()).add(b)
            apart.setdefault(b, set()).add(a)
        kept: set[int] = set()
        for c in sorted(size, key=lambda c: (-pages[c], -size[c], c)):
            if kept.isdisjoint(apart.get(c, ())):
                kept.add(c)
        self.classes = {t: c for t, c, _ in tokens if c in kept}
        self.sizes = size
        self.slots = {s: (marked, linked) for s, marked, linked in slots}

    def walk(self, paths: list[int], texts: list[int]) -> tuple[list[int], set[tuple[int, int]]]:
        """(the slot of each block: the place among the tokens of the innermost open class, and the path; pairs of classes that do not nest)."""
        slots, clashes, open_ = [], set(), []
        classes = self.classes

        def take(c: int) -> tuple[int, int]:
            k = next((k for k in range(len(open_) - 1, -1, -1) if open_[k][0] == c), len(open_))
            if k == len(open_):
                open_.append([c, 0])
            clashes.update((c, other) for other, _ in open_[k + 1 :])
            del open_[k + 1 :]
            open_[k][1] += 1
            place = (c, open_[k][1])
            if place[1] == self.sizes[c]:
                open_.pop()
            return place

        for path, text in zip(paths, texts, strict=True):
            place = take(classes[path]) if path in classes else tuple(open_[-1]) if open_ else (0, 0)
            slots.append(number(f"{place[0]} {place[1]} {path}"))
            if text in classes:
                take(classes[text])
        return slots, clashes


SEQUENCE = "host string, body binary, page struct<whole:binary,paths:array<bigint>,texts:array<bigint>,chars:array<int>,linked:array<int>,marked:array<int>>"


def sequences(pages: DataFrame, url: str, source: str) -> DataFrame:
    """Written (host, body, page): the tokens of each different page of a host in order. Pages with equal unmarked blocks are copies and count once."""
    kind = pa.struct([("whole", pa.binary()), *((n, pa.list_(pa.int64())) for n in ("paths", "texts")), *((n, pa.list_(pa.int32())) for n in ("chars", "linked", "marked"))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: dict[tuple[str, bytes], dict] = {}
            for link, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                found = [b for b in blocks(text or "") if b.dropped < 2]
                if all(b.dropped for b in found):
                    continue
                paths, texts = [number(b.path) for b in found], [number(b.path, b.text) for b in found]
                body = xxhash.xxh128_digest(repr([t for t, b in zip(texts, found, strict=True) if not b.dropped]))
                page = {"whole": xxhash.xxh128_digest(repr(texts)), "paths": paths, "texts": texts, "chars": [len(b.text) for b in found], "linked": [b.linked for b in found], "marked": [b.dropped for b in found]}
                key = (split_url(link)[0], body)
                if key not in rows or page["whole"] < rows[key]["whole"]:
                    rows[key] = page
            yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in rows], pa.string()), pa.array([k[1] for k in rows], pa.binary()), pa.array(list(rows.values()), kind)], names=["host", "body", "page"])

    rows = pages.select(F.col(f"`{url}`").cast("string"), F.col(f"`{source}`").cast("string")).mapInArrow(run, SEQUENCE)
    return write_table(rows.groupBy("host", "body").agg(F.min("page").alias("page")), "sequences")


def meet(rows: DataFrame, known: DataFrame, n_rows: int, *by: str) -> DataFrame:
    """rows with what is known of their host; large tables meet by host and salt, so that no host is a hot group."""
    if n_rows <= BROADCAST_ROWS:
        return rows.join(F.broadcast(known), "host", "left")
    salted = known.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("salt", F.pmod(F.xxhash64(*by), F.lit(SALTS)).cast("int")).join(salted, ["host", "salt"], "left")


def told(rows: DataFrame, names: list[str], each: Callable, merge: Callable) -> DataFrame:
    """(host, *names as long): what each(page, body, known) yields as (key, values), merged by key in a batch, the host's knowledge being made once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made: dict[str, Template] = {}
        for batch in batches:
            out: dict[tuple, tuple] = {}
            columns = [batch.column(k) for k in range(batch.num_columns)]
            for k, host in enumerate(columns[0].to_pylist()):
                if host not in made:
                    if len(made) > 1000:
                        made.clear()
                    made[host] = Template(*([tuple(x.values()) for x in c[k].as_py() or ()] for c in columns[3:]))
                for key, values in each(columns[2][k].as_py(), columns[1][k].as_py(), made[host]):
                    at = (host, *key)
                    out[at] = merge(out[at], values) if at in out else values
            flat = [(*k, *v) for k, v in out.items()]
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in flat], pa.string()), *(pa.array([x[i] for x in flat], pa.int64()) for i in range(1, len(names) + 1))], names=["host", *names])

    return rows.mapInArrow(run, ", ".join(["host string", *(f"{n} long" for n in names)]))


def _counted(page: dict, body: bytes, known: Template) -> Iterator[tuple]:
    yield (0,), (1, 1, 0)
    for token, times in Counter([*page["paths"], *page["texts"]]).items():
        yield (token,), (1, times, xxhash.xxh64_intdigest(body, times) >> 1)


def _ranked(page: dict, body: bytes, known: Template) -> Iterator[tuple]:
    """Each token's rank within the rounds of its class."""
    seen: Counter = Counter()
    for pair in zip(page["paths"], page["texts"], strict=True):
        for token in pair:
            c = known.classes.get(token)
            if c is not None:
                rank = seen[c] % known.sizes[c]
                seen[c] += 1
                yield (token,), (rank, rank)


def _clashing(page: dict, body: bytes, known: Template) -> Iterator[tuple]:
    for pair in known.walk(page["paths"], page["texts"])[1]:
        yield pair, ()


def _filling(page: dict, body: bytes, known: Template) -> Iterator[tuple]:
    """What each slot holds: pages, characters, marked and linked characters."""
    sums: dict[int, list[int]] = {}
    for slot, text, chars, linked, marked in zip(known.walk(page["paths"], page["texts"])[0], page["texts"], page["chars"], page["linked"], page["marked"], strict=True):
        if text not in known.classes:
            x = sums.setdefault(slot, [1, 0, 0, 0])
            for k, v in enumerate((chars, chars * (marked > 0), linked), 1):
                x[k] += v
    for slot, x in sums.items():
        yield (slot,), tuple(x)


def _plus(a: tuple, b: tuple) -> tuple:
    return tuple(x + y for x, y in zip(a, b, strict=True))


def templates(pages: DataFrame, url: str = "url", source: str = "html") -> DataFrame:
    """Written (host, tokens, clashes, slots), as ``Template`` takes them.

    Equal vectors are classes; of a class those tokens stay that have one rank on all pages; pairs of classes that do not nest
    are noted; slots are then labelled by what they hold. All are sums over pages that pre-aggregate, so no host is a hot
    group. As different pages differ, each class holds on pages whose other slots differ. A host's template has at most
    twice as many tokens, and as many slots, as its pages have on average, since each holds in half of them.
    """
    seqs = sequences(pages, url, source)
    lists = lambda df, name, *of: df.groupBy("host").agg(F.sort_array(F.collect_list(F.struct(*of))).alias(name))
    counts = told(seqs, ["token", "pages", "times", "vector"], _counted, lambda a, b: (a[0] + b[0], a[1] + b[1], a[2] ^ b[2]))
    counts = write_table(counts.groupBy("host", "token").agg(F.sum("pages").alias("pages"), F.sum("times").alias("times"), F.bit_xor("vector").alias("vector")).where(F.col("pages") >= LEAST_PAGES), "tokens")
    totals = counts.where("token = 0").select("host", F.col("pages").alias("all_pages"))
    held = lambda df: df.join(totals, "host").where((F.col("pages") >= LEAST_PAGES) & (F.col("pages") >= SUPPORT * F.col("all_pages")))
    found = write_table(held(counts.where("token <> 0")).select("host", "token", F.xxhash64("vector", "pages", "times").alias("class"), "pages"), "candidates")
    size = found.count()
    ranks = told(meet(seqs, lists(found, "tokens", "token", "class", "pages"), size, "body").select("host", "body", "page", "tokens"), ["token", "low", "high"], _ranked, lambda a, b: (min(a[0], b[0]), max(a[1], b[1])))
    ranks = ranks.groupBy("host", "token").agg(F.min("low").alias("low"), F.max("high").alias("high")).where("low = high").select("host", "token")
    stable = found.join(ranks, ["host", "token"])
    large = stable.groupBy("host", "class").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= LEAST_TOKENS).select("host", "class")
    tokens = write_table(lists(stable.join(large, ["host", "class"]), "tokens", "token", "class", "pages"), "classes")
    clashes = told(meet(seqs, tokens, size, "body").select("host", "body", "page", "tokens"), ["a", "b"], _clashing, lambda a, b: a).distinct()
    nested = write_table(tokens.join(lists(clashes, "clashes", "a", "b"), "host", "left"), "nested")
    filled = told(meet(seqs, nested, size, "body").select("host", "body", "page", "tokens", "clashes"), ["slot", "pages", "chars", "marked", "linked"], _filling, _plus)
    filled = held(filled.groupBy("host", "slot").agg(*(F.sum(c).alias(c) for c in ("pages", "chars", "marked", "linked"))))
    share = lambda c: (F.col(c) / F.greatest("chars", F.lit(1))).alias(c)
    slots = lists(filled.select("host", "slot", share("marked"), share("linked")), "slots", "slot", "marked", "linked")
    return write_table(nested.join(slots, "host", "full"), "templates")


def main_text(source: str | None, template: Template) -> str:
    """The blocks of the main slots, joined by an empty line.

    Constants of the template and slots that are mostly marked are left out; a block at no slot of the template goes by its
    own mark. Of the rest, articles are the main slots where a page has any text in one, else main elements, else all that
    is not mostly links.
    """
    found = [b for b in blocks(source or "") if b.dropped < 2]
    paths, texts = [number(b.path) for b in found], [number(b.path, b.text) for b in found]
    kept: list[tuple[Block, float]] = []
    for b, slot, text in zip(found, template.walk(paths, texts)[0], texts, strict=True):
        marked, linked = template.slots.get(slot, (float(b.dropped), 0.0))
        if text not in template.classes and marked < 0.5:
            kept.append((b, linked))
    level = max((b.main for b, _ in kept), default=0)
    return "\n\n".join(b.text for b, linked in kept if b.main == level and (level or (2 * b.linked < len(b.text) + 1 and linked < 0.5)))


def extract(pages: DataFrame, ident: str = "page_id", url: str = "url", source: str = "html") -> DataFrame:
    """Per row: page_id, url, text, n_chars. Null html is empty and gives an empty text; repeated rows are extracted each.

    Pages without a host form one group. Other columns are not read. Templates are deduced from all different pages of a host,
    in sums that pre-aggregate, so a host with a third of all pages is no hot group.
    """
    known = templates(pages, url, source)
    rows = pages.select(F.col(f"`{ident}`").cast("long").alias("page_id"), F.col(f"`{url}`").cast("string").alias("url"), F.col(f"`{source}`").cast("string").alias("html"))
    rest = F.when(F.instr("url", "://") > 0, F.substr(F.col("url"), F.instr("url", "://") + 3)).otherwise("")
    rows = rows.withColumn("host", F.translate(F.coalesce(F.regexp_extract(rest, "^[^/?#]*", 0), F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
    sizes = [F.coalesce(F.size(c), F.lit(0)) for c in ("tokens", "slots")]
    both = meet(rows, known, known.agg(F.sum(F.greatest(sizes[0], F.lit(0)) + F.greatest(sizes[1], F.lit(0)))).first()[0] or 0, "page_id", "html")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made: dict[str, Template] = {}
        for batch in batches:
            texts = []
            hosts = batch.column(3)
            for k, value in enumerate(batch.column(2)):
                host = hosts[k].as_py()
                if host not in made:
                    if len(made) > 1000:
                        made.clear()
                    made[host] = Template(*([tuple(x.values()) for x in batch.column(i)[k].as_py() or ()] for i in (4, 5, 6)))
                texts.append(main_text(value.as_py(), made[host]))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return both.select("page_id", "url", "html", "host", "tokens", "clashes", "slots").mapInArrow(run, "page_id long, url string, text string, n_chars long")
