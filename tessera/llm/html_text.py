"""Main text of web pages by differencing with the page of the nearest URL, with markup as a prior.

A page becomes a list of text blocks. Within each host, distinct pages are sorted by URL path and each is paired with the
neighbour that shares the longest path; the pair's blocks are aligned by their longest common subsequence, and shared ones
are deleted, unless the markup knows better: blocks in an article or main element are content even if another article has
the same line, those in menus, forms, notices and the like are template even if no other page has them, and where a page has
an article or main element, nothing else is its text. Equal pages of a host are one page for the pairing, so that they get
one text.
"""

from __future__ import annotations

import functools
import html
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tessera.llm.common import materialize, text_chunks

#: A tag whose attributes may hold quoted signs, and one that ends at the next sign, for pages whose quotes don't close.
QUOTED = re.compile(r"""<(/?)([a-zA-Z][^\s/>]*+)((?:[^>"']++|"[^"]*+"|'[^']*+')*+)>""")
PLAIN = re.compile(r"<(/?)([a-zA-Z][^\s/>]*+)([^>]*+)>")
COMMENT = re.compile(r"<!--.*?(?:-->|\Z)|<[!?/][^>]*+>", re.S)
NAMES = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
# Elements by what they do to text.
RAW = {"script", "style", "title", "textarea", "template", "iframe", "select", "option"}
BREAKS = set("address article aside blockquote body br center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html li main menu nav ol optgroup p pre search section summary table tbody tfoot thead tr ul".split())
CONTAINERS = set("article aside blockquote body details dialog div dl fieldset figure footer form header main menu nav ol search section table ul".split())
TEMPLATE_TAGS = {"nav", "footer", "aside", "form", "dialog", "menu", "search"}
TEMPLATE_NAMES = set("ad ads advert adverts advertisement banner breadcrumb breadcrumbs comment comments consent cookie cookies footer gdpr header login masthead menu modal nav navbar navigation newsletter notice pagination popup promo replies reply search share sharing sidebar signup social sponsored subscribe toolbar complementary contentinfo".split())
#: Words that may stand beside those in the name of a template element.
PLAIN_NAMES = set("area bar block bottom box button buttons col container form group inner left links list main outer panel right row section site slot text top unit wrap wrapper".split())
CONTENT, FREE, TEMPLATE = 0, 1, 2
#: Bits of a table of alignments that are held at a time; larger ones are divided.
TABLE_BITS = 1 << 28
#: Parts among which the pages of one text are dealt when decisions come back to them.
SALTS = 8


def template_name(attributes: str) -> bool:
    """Whether a class, id or role is made of words for template parts alone, so that ``related work`` or ``notice of death`` isn't."""
    for found in NAMES.findall(attributes):
        words = [w for w in re.split(r"[^a-z]+", "".join(found).lower()) if w]
        if words and any(w in TEMPLATE_NAMES for w in words) and all(w in TEMPLATE_NAMES or w in PLAIN_NAMES for w in words):
            return True
    return False


def blocks(page: str | None) -> list[tuple[int, str]]:
    """(kind, text) of every block in page order, references decoded, white space as single spaces; none is empty."""
    page = page or ""
    stack: list[tuple[str, int]] = []
    opened: Counter = Counter()
    kind, found, held, at, tag = FREE, [], [], 0, QUOTED

    def flush() -> None:
        if held:
            text = " ".join(html.unescape("".join(held)).split())
            if text:
                found.append((kind, text))
            held.clear()

    while at < len(page):
        sign = page.find("<", at)
        if sign < 0:
            held.append(page[at:])
            break
        if sign > at:
            held.append(page[at:sign])
        if m := COMMENT.match(page, sign):
            # An end tag also begins like this.
            if not (page.startswith("</", sign) and sign + 2 < len(page) and page[sign + 2].isalpha()):
                at = m.end()
                continue
        m = tag.match(page, sign)
        if m is None and tag is QUOTED and (m := PLAIN.match(page, sign)):
            tag = PLAIN
        if m is None:
            held.append("<")
            at = sign + 1
            continue
        at = m.end()
        close, name, attributes = m[1], m[2].lower(), m[3]
        if name in RAW:
            if not close and not attributes.endswith("/"):
                end = raw_end(name).search(page, at)
                at = end.end() if end else len(page)
            continue
        if name in BREAKS:
            flush()
        elif name in ("td", "th"):
            held.append(" ")
        if name not in CONTAINERS or (not close and attributes.endswith("/")):
            continue
        flush()
        if close:
            while opened[name]:
                last, kind = stack.pop()
                opened[last] -= 1
                if last == name:
                    break
            continue
        stack.append((name, kind))
        opened[name] += 1
        if kind != TEMPLATE:
            if name in TEMPLATE_TAGS or name == "header" and kind != CONTENT or attributes and template_name(attributes):
                kind = TEMPLATE
            elif name in ("article", "main") or attributes and re.search(r"""\brole\s*=\s*["']?main\b""", attributes, re.I):
                kind = CONTENT
    flush()
    return found


@functools.lru_cache(32)
def raw_end(name: str) -> re.Pattern:
    return re.compile(rf"</{re.escape(name)}\b[^>]*>", re.I)


def rows_of(a: list[int], b: list[int]) -> Iterator[int]:
    """After each element of a: bit j is 0 where b[: j + 1] shares one more with a so far than b[:j] does."""
    where: dict[int, int] = {}
    for j, x in enumerate(b):
        where[x] = where.get(x, 0) | 1 << j
    full = v = (1 << len(b)) - 1
    for x in a:
        u = v & where.get(x, 0)
        v = ((v + u) | (v - u)) & full
        yield v


def lengths(a: list[int], b: list[int]) -> np.ndarray:
    """Length of a longest common subsequence of a with each start of b."""
    v = (1 << len(b)) - 1
    for v in rows_of(a, b):  # noqa: B007  the last one counts
        pass
    bits = np.unpackbits(np.frombuffer(v.to_bytes(len(b) // 8 + 1, "little"), np.uint8), bitorder="little")[: len(b)]
    return np.concatenate([[0], np.cumsum(1 - bits.astype(np.int64))])


def common(a: list[int], b: list[int]) -> list[int]:
    """Positions in a of a longest common subsequence of a and b, in memory that doesn't grow with the product of their lengths."""
    low = 0
    while low < min(len(a), len(b)) and a[low] == b[low]:
        low += 1
    high = 0
    while high < min(len(a), len(b)) - low and a[-1 - high] == b[-1 - high]:
        high += 1
    x, y = a[low : len(a) - high], b[low : len(b) - high]
    ends = [*range(low)], [*range(len(a) - high, len(a))]
    if not x or not y or not set(x) & set(y):
        return ends[0] + ends[1]
    if len(x) * len(y) > TABLE_BITS and len(x) > 1:
        mid = len(x) // 2
        cut = int((lengths(x[:mid], y) + lengths(x[mid:][::-1], y[::-1])[::-1]).argmax())
        inner = common(x[:mid], y[:cut]) + [mid + i for i in common(x[mid:], y[cut:])]
    else:
        table, inner, i, j = list(rows_of(x, y)), [], len(x), len(y)
        while i and j:
            if table[i - 1] >> (j - 1) & 1:
                j -= 1
                continue
            i -= 1
            if not i or table[i - 1] >> (j - 1) & 1:
                inner.append(i)
                j -= 1
        inner.reverse()
    return ends[0] + [low + i for i in inner] + ends[1]


def signed(value: int) -> int:
    return value - (1 << 64) if value >> 63 else value


def parsed(batches: Iterator[pa.RecordBatch], texts: bool) -> Iterator[pa.RecordBatch]:
    """A digest of a page and its host and either its own lines (content, or all that isn't template where there is none) or what pairs compare:
    hashes of all blocks, and which of them only a pair can decide on."""
    for batch in text_chunks(batches, "html"):
        found = [blocks(page) for page in batch.column("html").to_pylist()]
        hashes = [[signed(xxhash.xxh64_intdigest(t.encode())) for _, t in f] for f in found]
        kinds = [bytes(k for k, _ in f) for f in found]
        hosts = batch.column("host").to_pylist()
        digest = pa.array([xxhash.xxh128_digest((o or "").encode() + b" " + np.array(h, np.int64).tobytes() + k) for o, h, k in zip(hosts, hashes, kinds, strict=True)], pa.binary())
        best = [min((k for k, _ in f), default=TEMPLATE) for f in found]
        if texts:
            lines = pa.array([[t for k, t in f if k == b and k != TEMPLATE] for f, b in zip(found, best, strict=True)], pa.list_(pa.string()))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("page_id", "url")), digest, lines], names=["page_id", "url", "digest", "lines"])
        else:
            open_ = pa.array([[i for i, (k, _) in enumerate(f) if k == b == FREE] for f, b in zip(found, best, strict=True)], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("host", "path")), digest, pa.array(hashes, pa.list_(pa.int64())), open_], names=["host", "path", "digest", "hashes", "open"])


SIDES = ("before", "after")
DECISION = "digest binary, n_blocks int, n_shared int, deleted array<int>"
DECIDED = ("digest", "n_blocks", "n_shared", "deleted")
EDGE = "host string, path string, digest binary, hashes array<bigint>, open array<int>, before_path string, before_hashes array<bigint>, after_path string, after_hashes array<bigint>"


def shared_start(a: str, b: str) -> int:
    n = min(len(a), len(b))
    return next((i for i in range(n) if a[i] != b[i]), n)


def decided(row: dict) -> tuple:
    """Of a page and its neighbours on its host: how many of its blocks the nearest one shares, and which undecided lines go for that.

    Nearest is the neighbour with the longer shared start of the path, the one before at a tie.
    """
    near = [(shared_start(row["path"], row[f"{s}_path"]), s) for s in SIDES if row[f"{s}_path"] is not None]
    shared: set[int] = set()
    if near:
        shared = set(common(row["hashes"], row[f"{max(near, key=lambda x: (x[0], x[1] == 'before'))[1]}_hashes"]))
    return row["digest"], len(row["hashes"]), len(shared), [k for k, i in enumerate(row["open"]) if i in shared]


def arrow_of(schema: str) -> pa.Schema:
    kinds = {"string": pa.string(), "binary": pa.binary(), "int": pa.int32(), "array<int>": pa.list_(pa.int32()), "array<bigint>": pa.list_(pa.int64())}
    return pa.schema([(n, kinds[k]) for n, k in (f.split(" ") for f in schema.split(", "))])


def between_neighbours(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Decisions on the pages of a sorted partition; those at its ends come with what is known, for the seams (place 0 and 1)."""
    from pyspark import TaskContext

    part, edge = TaskContext.get().partitionId(), EDGE.split(", ")
    names = [f.split(" ")[0] for f in edge]
    kinds = pa.schema([*arrow_of(DECISION), ("part", pa.int32()), ("place", pa.int32()), *(f for f in arrow_of(EDGE) if f.name != "digest")])

    def batch_of(rows: list[dict]) -> pa.RecordBatch:
        return pa.RecordBatch.from_pylist(rows, schema=kinds)

    def done(row: dict) -> dict:
        return dict(zip(DECIDED, decided(row), strict=True))

    def beside(row: dict, other: dict | None, side: str) -> None:
        same = other is not None and other["host"] == row["host"]
        row[f"{side}_path"], row[f"{side}_hashes"] = (other["path"], other["hashes"]) if same else (None, None)

    previous, place, out = None, 0, []
    for batch in batches:
        for row in batch.to_pylist():
            beside(row, previous, "before")
            if previous is not None:
                beside(previous, row, "after")
                out.append(done(previous) if place else {n: previous[n] for n in names} | {"part": part, "place": 0})
                place = 1
            previous = row
        if out:
            yield batch_of(out)
            out = []
    if previous is not None:
        beside(previous, None, "after")
        yield batch_of([{n: previous[n] for n in names} | {"part": part, "place": place}])


def at_seams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [dict(zip(DECIDED, decided(r), strict=True)) for r in batch.to_pylist()]
        yield pa.RecordBatch.from_pylist(rows, schema=arrow_of(DECISION))


def located(pages: DataFrame) -> DataFrame:
    """page_id, url, html, and of the URL the host in lower case and the path."""
    url = F.coalesce("url", F.lit(""))
    host = F.lower(F.regexp_extract(url, r"^(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//([^/?#]*)", 1))
    path = F.regexp_extract(url, r"^(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?(?://[^/?#]*)?([^?#]*)", 1)
    return pages.select("page_id", "url", "html", host.alias("host"), path.alias("path"))


def pair_decisions(pages: DataFrame) -> DataFrame:
    """(digest, n_blocks, n_shared, deleted) of each distinct page of each host, from its nearest URL; ``deleted`` numbers its lines.

    Pages of one host with equal blocks are one page, at the least of their paths. All are sorted by ranges, so that no host
    lands in one task, and rows at the ends of ranges meet in a second step of two rows a range.
    """
    rows = located(pages).mapInArrow(lambda b: parsed(b, False), "host string, path string, digest binary, hashes array<bigint>, open array<int>")
    distinct = rows.groupBy("host", "digest").agg(F.min("path").alias("path"), F.first("hashes").alias("hashes"), F.first("open").alias("open"))
    n = max(1, int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    order = ["host", "path", "digest"]
    ranged = distinct.select("host", "path", "digest", "hashes", "open").repartitionByRange(n, *order).sortWithinPartitions(*order)
    rest = ", ".join(f for f in EDGE.split(", ") if f.split(" ")[0] != "digest")
    found = materialize(ranged.mapInArrow(between_neighbours, f"{DECISION}, part int, place int, {rest}"))
    names = [f.split(" ")[0] for f in EDGE.split(", ")]
    edges, along = found.filter("part is not null").select("part", "place", *names), Window.orderBy("part", "place")
    for side, f in zip(SIDES, (F.lag, F.lead), strict=True):
        for column in ("host", "path", "hashes"):
            edges = edges.withColumn(f"{side}_next_{column}", f(column).over(along))
    filled = edges.select(*names[:5], *(F.coalesce(f"{side}_{c}", F.when(F.col(f"{side}_next_host") == F.col("host"), F.col(f"{side}_next_{c}"))).alias(f"{side}_{c}") for side in SIDES for c in ("path", "hashes")))
    return found.filter("part is null").select(*DECIDED).unionAll(filled.mapInArrow(at_seams, DECISION))


def extract_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars of every page, and of its blocks how many there are, how many the page of the nearest URL
    shares, and how many lines were deleted for that; lines are joined by line feeds.

    A null or empty page has an empty text, a null URL counts as an empty one, repeated rows stay, other columns aren't read.
    """
    kind = pages.schema["page_id"].dataType.simpleString()
    rows = located(pages).mapInArrow(lambda b: parsed(b, True), f"page_id {kind}, url string, digest binary, lines array<string>")
    # A text of very many pages is dealt among parts, to each of which its decision comes.
    decisions = pair_decisions(pages).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    joined = rows.withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int")).join(decisions, ["digest", "salt"], "left")
    lines = F.when(F.size("deleted") > 0, F.filter("lines", lambda _, i: ~F.array_contains("deleted", i))).otherwise(F.col("lines"))
    text = F.array_join(lines, "\n")
    return joined.withColumn("text", text).select("page_id", "url", "text", F.char_length("text").cast("long").alias("n_chars"), "n_blocks", "n_shared", F.size("deleted").alias("n_deleted"))
