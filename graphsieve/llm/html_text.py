"""Main text of web pages by differencing against the nearest page of the same host.

A page is cut into text lines, one for each block element, with character references decoded and white space
squeezed. Pages of a host stand in the order of their url paths; a page's partners are the nearest pages before and after it
with other lines than its own, however many copies stand between, the one with the longer common path first (of equal ones the page after). The
longest common subsequence of the two pages' lines is what their template contributes, and is deleted: shared lines
are not the page's own. A partner that shares most of a page's text is an edited copy or, where pages are short, a
sibling. If both are such, the host decides: lines that stand in most of its different pages are its template and are
deleted, the others stay. A host of fewer than three different pages cannot decide, and the page stays whole.

Every page is paired and aligned, whatever its markup. Markup comes second: an article that the page marks as such
(`article`, `main`, an articleBody) is protected, since articles of one host quote each other; and of the lines that
differencing leaves, those outside a marked article go, and those in navigation, headers, footers, asides, forms, dialogs,
scripts, styles, hidden elements, and elements whose class, id or role is the name of an advert, a notice, a menu,
a comment list and the like: what differs from page to page without being its text. Names count as whole tokens:
`cookie-banner` is a notice, `share-price` is not.

Edge cases. A null or empty page has the text "". Broken markup (unclosed tags, stray brackets) is read leniently.
Pages without a host have no partner. Repeated rows give repeated results, ids and urls may be null, an empty
table gives no rows, other columns are ignored.
"""

from __future__ import annotations

import functools
import html
import os.path
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import bucket_of, by_value, cut, ordered_buckets, small_batches
from .url_filter import split_url

by_value(__name__)

ATTRIBUTES = r"""(?:[^>=]++|=\s*+(?:"[^"]*+"|'[^']*+'|[^\s>"'][^\s>]*+)?+)*+"""
PIECE = re.compile(rf"<!--.*?(?:-->|\Z)|<(?P<raw>script|style|noscript|template|svg|iframe|textarea|title)\b{ATTRIBUTES}>.*?(?:</(?P=raw)\s*>|\Z)|<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*)(?P<attrs>{ATTRIBUTES})>|<[!?/][^>]*>|(?P<text>[^<]+|<)", re.S | re.I)
VALUE = re.compile(r"""([^\s=>"'/]+)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s>]+))?""")
PARTS = re.compile(r"[A-Z]?[a-z0-9]+|[A-Z]+(?![a-z])")
# Element names of HTML, and the words by which pages name their parts.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
LOOSE = frozenset("p li dt dd tr td th option h1 h2 h3 h4 h5 h6".split())
DROPPED = frozenset("nav header footer aside form dialog menu head button select object applet".split())
DROPPED_NAMES = frozenset(
    "nav navbar navigation menu header masthead footer sidebar ad ads advert advertisement adverts banner promo promotion sponsor sponsored cookie cookies consent notice notification alert popup modal overlay newsletter subscribe subscription comment comments disqus reply replies share sharing social related recommended breadcrumb breadcrumbs pagination pager widget login signup search toolbar copyright complementary contentinfo hidden".split()
)
PLACES = frozenset("site page main top bottom left right upper lower primary secondary global inner outer bar box block area container wrapper wrap section list item items slot unit form field link links icon icons button buttons user reader posts articles thread panel strip the and of".split())
OUTSIDE, NEUTRAL, MAIN = -1, 0, 1


@functools.lru_cache(4096)
def names_a_dropped_part(token: str) -> bool:
    """Whether a class, id or role names what is not text: a dropped word, alone or with others of its kind and
    words that say where it stands."""
    words = [w.lower() for w in PARTS.findall(token)]
    return any(w in DROPPED_NAMES for w in words) and all(w in DROPPED_NAMES or w in PLACES or w.isdigit() for w in words)


def role_of(tag: str, attrs: str, now: int) -> int:
    """The role of an element's lines, given that of what holds it."""
    if now == OUTSIDE or tag in DROPPED:
        return OUTSIDE
    given = {k.lower(): v.strip("\"'") for k, v in VALUE.findall(attrs)} if attrs else {}
    tokens = [t for k in ("class", "id", "role") for t in given.get(k, "").split()]
    if tag in ("article", "main") or given.get("role", "").lower() == "main" or "articlebody" in given.get("itemprop", "").lower().split():
        return OUTSIDE if any(w.lower() in ("comment", "comments") for t in tokens for w in PARTS.findall(t)) else MAIN
    if tag not in ("body", "html") and ("hidden" in given or given.get("aria-hidden") == "true" or re.search(r"display\s*:\s*none", given.get("style", "")) or any(map(names_a_dropped_part, tokens))):
        return OUTSIDE
    return now


def lines_of(page: str | None) -> tuple[list[str], list[int]]:
    """Text lines of a page and their roles."""
    texts: list[str] = []
    roles: list[int] = []
    held: list[str] = []
    stack: list[tuple[str, int]] = []
    role = NEUTRAL

    def close() -> None:
        if held:
            line = " ".join(html.unescape("".join(held)).split())
            held.clear()
            if line:
                texts.append(line)
                roles.append(role)

    for m in PIECE.finditer(page or ""):
        if (text := m["text"]) is not None:
            held.append(text)
            continue
        tag = (m["tag"] or "").lower()
        if not tag:
            if m["raw"]:
                close()
            continue
        if tag in INLINE:
            if tag == "img" or not stack and not m["attrs"]:
                continue
            if m["end"]:
                if stack and any(t == tag for t, _ in stack[-8:]) and stack[-1][0] == tag:
                    close()
                    stack.pop()
                    role = stack[-1][1] if stack else NEUTRAL
            elif m["attrs"] and role != OUTSIDE and role_of(tag, m["attrs"], role) == OUTSIDE:
                close()
                stack.append((tag, OUTSIDE))
                role = OUTSIDE
            continue
        if tag == "br":
            held.append(" ")
            continue
        close()
        if tag in VOID:
            continue
        if m["end"]:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == tag:
                    del stack[k:]
                    role = stack[-1][1] if stack else NEUTRAL
                    break
        elif tag in LOOSE:
            found = role_of(tag, m["attrs"], role) if m["attrs"] else role
            while stack and stack[-1][0] in LOOSE and stack[-1][0] == tag:
                stack.pop()
                role = stack[-1][1] if stack else NEUTRAL
                found = role_of(tag, m["attrs"], role) if m["attrs"] else role
            if found != role:
                stack.append((tag, found))
                role = found
        else:
            while stack and stack[-1][0] in LOOSE:
                stack.pop()
                role = stack[-1][1] if stack else NEUTRAL
            role = role_of(tag, m["attrs"], role)
            stack.append((tag, role))
    close()
    return texts, roles


def common_lines(a: np.ndarray, b: np.ndarray, cells: int = 1 << 20) -> np.ndarray:
    """Which lines of a stand in a longest common subsequence of a and b. Memory stays linear in the lines."""
    out = np.zeros(len(a), bool)
    mine = np.flatnonzero(np.isin(a, b))
    x, y = a[mine], b[np.isin(b, a)]

    def rows(p: np.ndarray, q: np.ndarray, keep: bool) -> np.ndarray | list[np.ndarray]:
        """Lengths for all prefixes of q, after all of p or after each of its prefixes."""
        row = np.zeros(len(q) + 1, np.int32)
        kept = [row]
        for line in p:
            new = row.copy()
            new[1:] = np.maximum(row[1:], row[:-1] + (q == line))
            row = np.maximum.accumulate(new)
            if keep:
                kept.append(row)
        return kept if keep else row

    def align(lo: int, hi: int, low: int, high: int) -> None:
        if lo == hi or low == high:
            return
        if (hi - lo) * (high - low) > cells and hi - lo > 1:
            mid = (lo + hi) // 2
            best = rows(x[lo:mid], y[low:high], False) + rows(x[mid:hi][::-1], y[low:high][::-1], False)[::-1]
            split = low + int(np.argmax(best))
            align(lo, mid, low, split)
            align(mid, hi, split, high)
            return
        table = rows(x[lo:hi], y[low:high], True)
        i, j = hi - lo, high - low
        while i and j:
            if table[i][j] == table[i - 1][j]:
                i -= 1
            elif table[i][j] == table[i][j - 1]:
                j -= 1
            else:
                i, j = i - 1, j - 1
                out[mine[lo + i]] = True

    align(0, len(x), 0, len(y))
    return out


def read_pages(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(row columns, html) -> the row columns with roles, lengths and hashes of all lines, and the texts of those that
    markup would keep."""
    for batch in batches:
        lines, roles, sizes, hashes = [], [], [], []
        for page in batch.column("html"):
            texts, kinds = lines_of(page.as_py())
            least = MAIN if MAIN in kinds else NEUTRAL
            lines.append([x if role >= least else None for x, role in zip(texts, kinds, strict=True)])
            roles.append(kinds)
            sizes.append([len(x) for x in texts])
            hashes.append([xxhash.xxh64_intdigest(x.encode("utf-8", "surrogatepass")) - (1 << 63) for x in texts])
        names = ["page_id", "url", "host", "path", "key"]
        whole = [(lines, pa.string()), (roles, pa.int8()), (sizes, pa.int32()), (hashes, pa.int64())]
        yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), *(pa.array(x, pa.list_(t)) for x, t in whole)], [*names, "lines", "roles", "sizes", "hashes"])


def template_lines(roles: np.ndarray, sizes: np.ndarray, hashes: np.ndarray, partners: list[list[int]], copy: float, usual: list[int] | None = None) -> np.ndarray:
    """Which lines differencing deletes. partners: the line hashes of neighbouring pages, nearest first; usual: those of
    the lines that stand in most pages of the host. Lines of a marked article are protected."""
    open_ = roles != MAIN
    weight = np.where(roles != OUTSIDE, sizes, 0)
    for other in partners:
        shared = common_lines(hashes, np.array(other, np.int64))
        if weight[shared].sum() <= copy * weight.sum() or not (open_ & (roles != OUTSIDE)).any():
            return shared & open_
    gone = np.isin(hashes, np.array(usual or [], np.int64)) if partners else np.zeros(len(hashes), bool)
    return np.zeros(len(hashes), bool) if gone[roles != OUTSIDE].all() else gone & open_


def difference(copy: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, counts = [], []
            for row in batch.to_pylist():
                near = []
                for side in ("before", "after"):
                    if (other := row[side]) is not None and row["host"] and other["host"] == row["host"]:
                        near.append((-len(os.path.commonprefix([other["path"], row["path"]])), side == "before", other["hashes"]))
                near.sort(key=lambda x: x[:2])
                roles = np.array(row["roles"], np.int8)
                gone = template_lines(roles, np.array(row["sizes"], np.int64), np.array(row["hashes"], np.int64), [x[2] for x in near], copy, row["usual"])
                kept = ~gone & (roles >= (MAIN if MAIN in row["roles"] else NEUTRAL))
                texts.append(" ".join(row["lines"][k] for k in np.flatnonzero(kept).tolist()))
                counts.append((len(roles), int(gone.sum()), int((~gone & ~kept).sum())))
            cols = list(zip(*counts, strict=True)) or [[]] * 3
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), *(pa.array(c, pa.int64()) for c in cols)], ["page_id", "url", "text", "n_lines", "n_shared", "n_marked"])

    return run


def usual_lines(read: DataFrame, hosts: DataFrame) -> DataFrame:
    """host, usual: hashes of the lines that stand in more than half of a host's different pages, if it has three."""
    contents = read.select("host", "content", "hashes").join(hosts, "host", "left_semi").dropDuplicates(["host", "content"])
    pages = contents.groupBy("host").agg(F.count("*").alias("pages")).where("pages >= 3")
    lines = contents.select("host", F.explode(F.array_distinct("hashes")).alias("line")).groupBy("host", "line").agg(F.count("*").alias("n"))
    return lines.join(pages, "host").where("2 * n > pages").groupBy("host").agg(F.collect_list("line").alias("usual"))


def visits(slim: DataFrame) -> list[tuple[str, int, int]]:
    """(key, bucket, guest): the pages that other buckets need, as the nearest with another content than their own
    last (guest 1) or first page (guest -1). The driver sees a row for each bucket."""
    ends = slim.groupBy("bucket").agg(F.min("key").alias("lo"), F.max("key").alias("hi"), F.min_by("content", "key").alias("lead"), F.max_by("content", "key").alias("tail"))
    more = slim.join(F.broadcast(ends), "bucket").groupBy("bucket", "lo", "hi", "lead", "tail")
    rows = sorted(more.agg(F.min(F.when(F.col("content") != F.col("lead"), F.col("key"))).alias("lo2"), F.max(F.when(F.col("content") != F.col("tail"), F.col("key"))).alias("hi2")).collect())
    out = []
    for k, row in enumerate(rows):
        for guest, others, own in ((1, rows[k + 1 :], row.tail), (-1, rows[:k][::-1], row.lead)):
            for x in others:
                first, content, second = (x.lo, x.lead, x.lo2) if guest == 1 else (x.hi, x.tail, x.hi2)
                if (key := first if content != own else second) is not None:
                    out.append((key, row.bucket, guest))
                    break
    return out


def with_partners(read: DataFrame, slim: DataFrame) -> DataFrame:
    """All pages, with before and after: the nearest pages of another content."""
    spark = read.sparkSession
    away = spark.createDataFrame(visits(slim), "key string, bucket int, guest int").groupBy("key").agg(F.collect_list(F.struct("bucket", "guest")).alias("away"))
    home = F.array(F.struct("bucket", F.lit(0).alias("guest")))
    dealt = read.join(F.broadcast(away), "key", "left").withColumn("place", F.explode(F.concat(home, F.coalesce("away", F.filter(home, lambda _: F.lit(False))))))  # at most two rows for each bucket
    dealt = dealt.withColumn("bucket", F.col("place.bucket")).withColumn("guest", F.col("place.guest")).drop("place", "away")
    for c in ("lines", "roles", "sizes", "url"):
        dealt = dealt.withColumn(c, F.when(F.col("guest") == 0, F.col(c)))
    seen = F.struct("host", "path", "hashes")
    for side, order in (("before", ("guest", "key", "content")), ("after", (F.desc("guest"), F.desc("key"), F.desc("content")))):
        line = W.partitionBy("bucket").orderBy(*order)
        fresh = F.lag("content").over(line) != F.col("content")
        dealt = dealt.withColumn("_met", F.when(fresh, F.lag(seen).over(line)))
        dealt = dealt.withColumn(side, F.last("_met", ignorenulls=True).over(line.rowsBetween(W.unboundedPreceding, 0)))
    return dealt.where("guest = 0")


def main_text(pages: DataFrame, *, page_id: str = "page_id", url: str = "url", page: str = "html", copy: float = 0.8, octets_each: int = 4 << 20) -> DataFrame:
    """For every row of pages page_id, url, text; n_lines of the page, n_shared that differencing deleted, and n_marked
    that markup deleted of those left."""
    host, path = split_url(F.col(url))
    rows = small_batches(pages).select(F.col(page_id).cast("long").alias("page_id"), F.col(url).alias("url"), F.col(page).alias("html"), host.alias("host"), path.alias("path"))
    name = F.coalesce(F.lpad(F.col("page_id").cast("string"), 20, "0"), F.hex(F.xxhash64("html")))
    rows = rows.withColumn("key", F.concat_ws("\u0001", "host", "path", name))
    octets = F.coalesce(F.octet_length("html"), F.lit(0)) + 100
    starts, _ = ordered_buckets(rows.select("key", octets.alias("octets")), "key", octets_each, F.col("octets"))
    kept = "page_id long, url string, host string, path string, key string, lines array<string>, roles array<tinyint>, sizes array<int>, hashes array<long>"
    read = rows.select("page_id", "url", "host", "path", "key", "html").mapInArrow(read_pages, kept)
    read = read.withColumn("content", F.xxhash64("host", "hashes")).withColumn("bucket", bucket_of(F.col("key"), starts, "string"))
    slim = cut(read.select("host", "key", "content", "bucket", (~F.array_contains("roles", F.lit(MAIN).cast("tinyint"))).alias("bare")))
    ready = with_partners(read, slim)
    bare = slim.where("bare and host != ''").select("host")
    if bare.isEmpty():
        ready = ready.withColumn("usual", F.lit(None).cast("array<long>"))
    else:
        ready = ready.join(usual_lines(read, bare.distinct()), "host", "left")
    names = ["page_id", "url", "host", "path", "lines", "roles", "sizes", "hashes", "before", "after", "usual"]
    return ready.select(names).mapInArrow(difference(copy), "page_id long, url string, text string, n_lines long, n_shared long, n_marked long")


def main_text_query(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for every page, and the counts of main_text."""
    return main_text(pages).withColumn("n_chars", F.length("text").cast("long"))
