"""Main text of web pages: a host suffix array over all pages, with markup as evidence.

Each page is read once into blocks, each in a zone: ``article`` (an article element, or main content marked as such),
``chrome`` (menus, headers, footers, sidebars, notices, adverts, forms, reader comments) or ``body`` (anything else that
shows). A page's own blocks are those of its article where markup tells it, else its body blocks; chrome never is.

The token streams of all blocks of all pages of a host are concatenated into a suffix array, cut at ``min_tokens``. A
substring is boilerplate if ``min_pages`` pages and ``min_share`` of the host's pages hold it outside a marked article; what
is only ever repeated inside marked articles is a quote or a reprint, not boilerplate. Tokens of own blocks that boilerplate covers go,
the other runs are the page's text. Pages with the same own blocks count as one page, so an article crawled or
reprinted under several page_ids keeps its text, and a quote that few pages share stays in each.

Limits: chrome that markup doesn't tell and that has less than ``min_tokens`` tokens, is on fewer than ``min_pages``
different pages of its host or on less than ``min_share`` of them stays in the text; on pages without a marked article a passage that so many
different bodies quote goes. Copies that differ in a token are different pages.

A host is worked on in shards of about ``shard_tokens`` tokens (whole pages, dealt by the hash of their body), so the
array fits a worker whatever a host's size. A substring that ``need`` pages of a host hold is held by need / shards of them in
one shard at least: shards offer the hashes of those, all shards count the offered ones, and the sums decide, so a repeat
counts across shards as it does within one.

Defined cases: null or empty html gives empty text; a null url is the host ""; end tags may be left out where HTML lets
them; broken markup is read as far as it goes (an unfinished tag at the end is dropped, an unfinished reference stays);
references are decoded within a run of text, never across a tag; repeated rows each have a row and don't count as
distinct pages when their own blocks agree; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import hashlib
import html as entities
import math
import re
import zlib
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from localfirst.llm.common import by_id_filter, by_key, materialize, record_batches, ship_package, tidy

_TAG = re.compile(
    r"<!--.*?(?:--!?>|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>?|</(?![A-Za-z])[^>]*>?"
    r"|<(?P<end>/?)(?P<name>[A-Za-z][^\s/>]*)(?P<attrs>(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)(?:>|\Z)"
    r"|<(?P<end2>/?)(?P<name2>[A-Za-z][^\s/>]*)(?P<attrs2>[^>]*+)(?:>|\Z)",
    re.DOTALL,
)
_ATTR = re.compile(r"([^\s=\"'/<>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe xmp noembed noframes template".split())
DROP = frozenset("svg math select button object canvas audio video map datalist applet".split())
#: elements that never enclose the page's article
STRONG = frozenset("nav footer aside dialog menu search".split())
BLOCK = frozenset(
    "address article aside blockquote body br center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6"
    " header hgroup hr html legend li main menu nav ol option p pre search section summary table caption tbody td tfoot th thead tr ul".split()
)
CLOSES_P = BLOCK - {"br", "td", "th", "tr", "tbody", "thead", "tfoot", "caption", "body", "html", "option", "legend"}
#: an opening tag ends an open element of the same family, unless one of the second set stands between
FAMILY = {n: (f, frozenset(s)) for f, s in ((("li",), ("ul", "ol", "menu")), (("dt", "dd"), ("dl",)), (("td", "th"), ("table", "tr")), (("tr",), ("table",)), (("option",), ("select",))) for n in f}
#: names in class, id or role that mark chrome
NAMES = frozenset(
    "ad ads advert adverts advertisement advertising advertorial sponsor sponsored promo promotion banner cookie cookies consent gdpr notice sidebar"
    " menu nav navbar navigation breadcrumb breadcrumbs footer comment comments commentlist replies disqus share sharing social related recommended"
    " newsletter subscribe subscription popup modal overlay pagination pager toolbar masthead complementary contentinfo search dialog".split()
)
ARTICLE_NAMES = frozenset("comment comments reply ad ads advert sponsored promo".split())
HEADER_NAMES = frozenset("header masthead topbar".split())
_NO = frozenset("has with no without is not".split())


def _attributes(text: str) -> dict[str, str]:
    return {m[1].lower(): entities.unescape(m[2] or m[3] or m[4] or "") for m in _ATTR.finditer(text)}


def _named(attrs: dict[str, str]) -> set[str]:
    """Class, id and role names, whole and the ends of compound ones (``site-footer``, ``ad_top``)."""
    out = set()
    for key in ("class", "id", "role"):
        for name in re.sub(r"(?<=[a-z])(?=[A-Z])", "-", attrs.get(key, "")).lower().split():
            parts = [p for p in re.split(r"[-_:.]+", name) if p]
            out.add(name)
            if parts and not _NO & set(parts):
                out |= {parts[0], parts[-1]}
    return out


#: elements that hold running text: inside an article their names say nothing about chrome, except those of adverts
TEXT = frozenset("p span b i em strong a q cite blockquote pre code figure figcaption img picture h1 h2 h3 h4 h5 h6 li dt dd td th tr tbody thead caption mark small sub sup u s abbr time".split())
ADVERTS = frozenset("ad ads advert adverts advertisement sponsored".split())


@dataclass(frozen=True)
class Zone:
    """``kind``: body, main, article, chrome or drop. ``weak``: below chrome that may enclose an article after all (a form, a
    container named like chrome). ``group``: number of the outermost article."""

    kind: str = "body"
    weak: bool = False
    group: int = 0


BODY, DROPPED = Zone(), Zone("drop")


def _zone(tag: str, attrs: str, zone: Zone, groups: int) -> Zone:
    """The zone inside an element, given the zone around it; a new article gets the number ``groups`` + 1."""
    kind = zone.kind
    if kind == "drop" or kind == "chrome" and not zone.weak:
        return zone
    if tag in DROP:
        return DROPPED
    found = _attributes(attrs) if attrs and not attrs.isspace() else {}
    if found and ("hidden" in found or found.get("aria-hidden") == "true" or re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", found.get("style", ""))):
        return DROPPED
    if tag in ("html", "body"):
        return zone
    names = _named(found) if found else set()
    if tag == "article" or found.get("itemprop") == "articleBody":
        if names & ARTICLE_NAMES:
            return Zone("chrome")
        return zone if kind == "article" else Zone("article", zone.weak, groups + 1)
    if tag == "main" or found.get("role") == "main":
        if names & ARTICLE_NAMES:
            return Zone("chrome")
        return zone if kind == "article" else Zone("main", zone.weak)
    if kind == "chrome":
        return Zone("chrome") if tag in STRONG else zone
    if tag in STRONG:
        return Zone("chrome")
    if kind in ("article", "main"):
        whole = {n for k in ("class", "id", "role") for n in found.get(k, "").lower().split()}
        if tag in TEXT:
            named = bool(whole & ADVERTS)
        else:
            named = bool(whole & NAMES) or bool({re.split(r"[-_:.]", n)[0] for n in whole if not _NO & set(re.split(r"[-_:.]+", n))} & NAMES)
        return Zone("chrome") if tag == "form" or named else zone
    if tag == "form" or names & NAMES:
        return Zone("chrome", True)
    if tag == "header" or names & HEADER_NAMES:
        return Zone("chrome")
    return zone


@dataclass
class Block:
    text: str
    zone: Zone
    headline: bool = False


def parse(html: str) -> list[Block]:
    """Every block that shows, in page order."""
    out: list[Block] = []
    stack: list[tuple[str, Zone]] = []  # open elements and the zone inside each
    held: list[str] = []
    zone, at, n, groups = BODY, 0, len(html), 0

    def flush() -> None:
        if held:
            text = " ".join("".join(held).split())
            if text:
                out.append(Block(text, zone, zone.kind == "main" and any(t == "h1" for t, _ in stack)))
            held.clear()

    def pop_to(k: int) -> None:
        nonlocal zone
        new = stack[k - 1][1] if k else BODY
        if new != zone:
            flush()
            zone = new
        del stack[k:]

    while at < n:
        m = _TAG.search(html, at)
        start = m.start() if m else n
        if start > at and zone.kind != "drop":
            run = html[at:start]
            held.append(entities.unescape(run) if "&" in run else run)  # run by run: a reference never spans a tag
        if not m:
            break
        at = m.end()
        name = m["name"] or m["name2"]
        if not name:
            continue
        if html[at - 1] != ">":
            break  # an unfinished tag at the end
        tag = name.lower()
        if m["end"] or m["end2"]:
            if tag in BLOCK:
                flush()
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == tag:
                    pop_to(k)
                    break
            continue
        if tag in BLOCK and tag != "br":
            flush()
        elif tag == "br":
            held.append(" ")
        if tag in RAW:
            end = re.compile(rf"</{tag}(?=[\s/>])[^>]*>?", re.IGNORECASE).search(html, at)
            at = end.end() if end else n
            continue
        if tag in VOID:
            continue
        if tag in CLOSES_P:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == "p":
                    pop_to(k)
                    break
                if stack[k][0] in BLOCK:
                    break
        if tag in FAMILY:
            family, walls = FAMILY[tag]
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] in family:
                    pop_to(k)
                    break
                if stack[k][0] in walls:
                    break
        attrs = m["attrs"] if m["name"] else m["attrs2"]
        new = _zone(tag, attrs, zone, groups)
        groups = max(groups, new.group)
        if new != zone:
            flush()
            zone = new
        stack.append((tag, new))
    flush()
    return out


def _chosen(blocks: list[Block]) -> list[str]:
    """The zone of each block by what the whole page shows.

    Articles outside chrome come first, then main content, then what only weak chrome encloses, unless more text than
    that stands in the open. Of several articles those of at least half of the longest one's length are the article,
    teasers are chrome. A headline in main content belongs to the article that follows it."""

    def size(kind: str, weak: bool) -> int:
        return sum(len(b.text) for b in blocks if b.zone.kind == kind and b.zone.weak == weak)

    pick = None
    for kind, weak in (("article", False), ("main", False), ("article", True), ("main", True)):
        if size(kind, weak) and (not weak or size(kind, weak) >= size("body", False)):
            pick = (kind, weak)
            break
    per: dict[int, int] = {}
    for b in blocks:
        if (b.zone.kind, b.zone.weak) == pick:
            per[b.zone.group] = per.get(b.zone.group, 0) + len(b.text)
    large = {g for g, n in per.items() if 2 * n >= max(per.values())}
    out, begun = [], False
    for b in blocks:
        kind, weak = b.zone.kind, b.zone.weak
        if (kind, weak) == pick:
            out.append(kind if b.zone.group in large else "chrome")
            begun |= b.zone.group in large
        elif b.headline and pick == ("article", weak) and not begun:
            out.append("article")
        else:
            out.append("chrome" if kind == "article" or weak else "body" if kind == "main" else kind)
    return out


def read_blocks(html: str) -> list[tuple[str, str]]:
    """(text, zone) of every block that shows, in page order; zones article, main, chrome, body."""
    blocks = parse(html)
    return [(b.text, z) for b, z in zip(blocks, _chosen(blocks), strict=True)]


def marked_text(blocks: list[tuple[str, str]]) -> str | None:
    """The article's text where markup tells it, else None."""
    for wanted in ("article", "main"):
        if any(z == wanted for _, z in blocks):
            return " ".join(t for t, z in blocks if z == wanted)
    return None


def host_of(url: str | None) -> str:
    m = re.match(r"(?:[A-Za-z][A-Za-z0-9+.-]*:)?//([^/?#]*)", url or "")
    return m[1].rpartition("@")[2].lower() if m else ""


def suffix_classes(tokens: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """A suffix array sorted to ``depth`` tokens (a power of two), by prefix doubling: the order of suffixes, and
    each suffix's class; suffixes of one class share their first ``depth`` tokens."""
    rank, width = tokens.astype(np.int64), 1
    while width < depth:
        after = np.full(len(rank), -1, np.int64)
        after[:-width] = rank[width:]
        pair = (rank << 32) + after + 1
        rank = np.unique(pair, return_inverse=True)[1].astype(np.int64)
        width *= 2
    return np.argsort(rank, kind="stable"), rank


_BASE = np.uint64(0x9E3779B97F4A7C15)


class TokenStreams:
    """The concatenated streams of a shard under a suffix array.

    ``pages``: whose stream each is. ``counts``: which streams make a page count as holder of a substring (all unless given)."""

    def __init__(self, streams: list[list[str]], pages: list, depth: int, counts: list[bool] | None = None):
        self.depth, self.lengths = depth, np.array([len(s) for s in streams], np.int64)
        self.empty = not self.lengths.sum()
        if self.empty:
            return
        numbers, words = pd.factorize(np.array([w for s in streams for w in s], object))
        self.starts = np.cumsum(self.lengths + 1) - (self.lengths + 1)
        self.ends = self.starts + self.lengths
        stream = np.repeat(np.arange(len(streams)), self.lengths)
        place = np.arange(len(numbers)) + stream
        tokens = np.empty(int((self.lengths + 1).sum()), np.int64)
        tokens[place] = numbers
        tokens[self.ends] = len(words) + np.arange(len(streams))  # a stream ends in a token of its own: nothing crosses
        self.hashes = np.zeros(len(tokens), np.uint64)
        self.hashes[place] = np.fromiter((xxhash.xxh64_intdigest(w.encode("utf-8", "replace")) for w in words), np.uint64, len(words))[numbers]
        owner, whose = np.empty(len(tokens), np.int64), pd.factorize(pd.Series(pages, dtype=object))[0]
        owner[place], owner[self.ends] = whose[stream], whose
        told = np.zeros(len(tokens), bool)
        told[place] = True if counts is None else np.array(counts, bool)[stream]
        order, self.classes = suffix_classes(tokens, depth)
        self.whole = np.arange(len(tokens)) + depth <= np.repeat(self.ends, self.lengths + 1)
        order = order[told[order] & self.whole[order]]
        pairs = np.unique(self.classes[order] * (int(owner.max()) + 1) + owner[order]) // (int(owner.max()) + 1)  # class and page, once each
        self.pages = np.bincount(pairs, minlength=int(self.classes.max()) + 1)

    def windows(self, least: int = 1) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Classes of whole substrings that at least ``least`` pages hold, the hashes of their tokens, and their pages."""
        if self.empty:
            return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        at = np.flatnonzero(self.whole & (self.pages[self.classes] >= least))
        classes, first = np.unique(self.classes[at], return_index=True)
        h = np.zeros(len(classes), np.uint64)
        for j in range(self.depth):
            h = (h ^ (h >> np.uint64(29))) * _BASE + self.hashes[at[first] + j]
        return classes, h.view(np.int64), self.pages[classes]

    def covered(self, min_pages: int, also: np.ndarray | None = None) -> list[np.ndarray]:
        """Per stream, which tokens lie in a substring that ``min_pages`` pages hold here, or whose hash is in ``also``."""
        if self.empty:
            return [np.zeros(n, bool) for n in self.lengths]
        often = self.pages >= min_pages
        if also is not None and len(also):
            classes, hashes, _ = self.windows(0)
            often[classes[np.isin(hashes, also)]] = True
        at = np.flatnonzero(often[self.classes] & self.whole)
        size = len(self.classes) + self.depth + 1
        mask = np.cumsum(np.bincount(at, minlength=size) - np.bincount(at + self.depth, minlength=size))[: len(self.classes)] > 0
        return [mask[a:b] for a, b in zip(self.starts, self.ends, strict=True)]


def covered(streams: list[list[str]], pages: list, depth: int, min_pages: int) -> list[np.ndarray]:
    """Per stream, which tokens lie in a substring of ``depth`` or more tokens that ``min_pages`` distinct pages hold."""
    return TokenStreams(streams, pages, depth).covered(min_pages)


_N, _S = pa.int64(), pa.string()
_STREAM = {"page_id": _N, "url": _S, "host": _S, "body": pa.binary(), "row": _N, "copy_of": _N, "marked": pa.bool_(), "n_tokens": _N, "own": pa.binary(), "rest": pa.binary()}
_STREAM_DDL = "page_id BIGINT, url STRING, host STRING, body BINARY, row BIGINT, copy_of BIGINT, marked BOOLEAN, n_tokens BIGINT, own BINARY, rest BINARY"
_TEXT = {"page_id": _N, "url": _S, "row": _N, "text": _S, "n_tokens": _N, "n_covered": _N}
_TEXT_DDL = "page_id BIGINT, url STRING, row BIGINT, text STRING, n_tokens BIGINT, n_covered BIGINT"
SHARD_TOKENS = 1 << 16
KEPT_COPIES = 8
SEEN_BODIES = 200_000  # bodies whose first page a task remembers
MAX_BROADCAST_HOSTS = 200_000  # hosts of more than one shard; beyond this they are joined by host


def packed(blocks: list[str]) -> bytes:
    """Blocks, which hold no line ends, as compressed lines."""
    return zlib.compress("\n".join(blocks).encode("utf-8", "replace"), 6) if blocks else b""


def unpacked(data: bytes | None) -> list[str]:
    return zlib.decompress(data).decode("utf-8").split("\n") if data else []


def page_streams(pages: DataFrame) -> DataFrame:
    """Every page's blocks, read once: ``own``, the article as far as markup tells it (all body blocks if it doesn't), and
    ``rest``, all other blocks that show; both packed.

    ``body`` is a digest of own. A task keeps the blocks of the first ``KEPT_COPIES`` pages with a body on a host; further
    copies in that task only name the first one's row (``copy_of``)."""
    ship_package(pages.sparkSession)

    def read(batches):
        from pyspark import TaskContext

        row, seen = TaskContext.get().partitionId() << 33, {}
        for b in batches:
            for page, url, html in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                blocks = read_blocks(html.as_py() or "")
                zones = {z for _, z in blocks}
                pick = "article" if "article" in zones else "main" if "main" in zones else "body"
                own, rest = [t for t, z in blocks if z == pick], [t for t, z in blocks if z != pick]
                host, body = host_of(url), hashlib.blake2b("\n".join(own).encode("utf-8", "replace"), digest_size=16).digest()
                first, n = seen.get((host, body), (row, 0))
                seen[host, body] = first, n + 1
                if n < KEPT_COPIES:
                    yield page, url, host, body, row, None, pick != "body", sum(t.count(" ") + 1 for t in own + rest), packed(own), packed(rest)
                else:
                    yield page, url, host, body, row, first, pick != "body", sum(t.count(" ") + 1 for t in own + rest), None, None
                if len(seen) > SEEN_BODIES:
                    seen.clear()
                row += 1

    def run(batches):
        yield from record_batches(read(batches), _STREAM)

    wanted = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return wanted.mapInArrow(tidy("html", run), _STREAM_DDL)


def _need(bodies: int, min_pages: int, min_share: float) -> int:
    return max(min_pages, math.ceil(bodies * min_share - 1e-9))


def _load(rows, only_outside: bool = False) -> tuple[list, list, list, list]:
    """(words, body, counts, place) of the streams of a shard's pages; one page stands for all with its body."""
    words, owner, counts, place, seen = [], [], [], [], set()
    for k, (body, marked, own, rest) in enumerate(rows):
        if body in seen:
            continue
        seen.add(body)
        for mine, blocks in ((True, own), (False, rest)):
            outside = not (mine and marked)
            if only_outside and not outside:
                continue
            for i, t in enumerate(blocks):
                words.append(t.split(" "))
                owner.append(body)
                counts.append(outside)
                place.append((k, i) if mine else None)
    return words, owner, counts, place


def unique_runs(streams: DataFrame, min_tokens: int = 8, min_pages: int = 3, min_share: float = 0.5, shard_tokens: int = SHARD_TOKENS) -> DataFrame:
    """page_id, url, row, text, n_tokens, n_covered of every page: what the host's suffix array leaves of its own blocks."""
    spark, depth = streams.sparkSession, 1 << max(0, min_tokens - 1).bit_length()
    full = streams.where("copy_of IS NULL")
    bodies = full.where("n_tokens > 0").groupBy("host", "body").agg(F.max("n_tokens").alias("n_tokens"))
    hosts = bodies.groupBy("host").agg(F.count("*").alias("bodies"), F.sum("n_tokens").alias("n_tokens"))
    large = materialize(hosts.where(F.col("n_tokens") > shard_tokens).select("host", F.ceil(F.col("n_tokens") / shard_tokens).alias("shards"), F.greatest(F.lit(min_pages), F.ceil(F.col("bodies") * F.lit(float(min_share)) - 1e-9)).cast("long").alias("need")), "large-hosts")
    sharded = large.count()
    # hosts of more than one shard: broadcast while they are few, else a join by host
    side = F.broadcast(large) if sharded <= MAX_BROADCAST_HOSTS else large
    dealt = full.join(side, "host", "left").withColumn("shard", F.pmod(F.xxhash64("body"), F.coalesce("shards", F.lit(1))))
    payload = ["page_id", "url", "row", "body", "marked", "own", "rest", "shards", "need", "n_tokens"]
    nothing = [F.lit(None).cast(dealt.schema[c].dataType).alias(c) for c in payload]
    pages = dealt.select("host", "shard", F.lit(1).alias("kind"), F.lit(None).cast("long").alias("h"), *payload)

    def grouped(rows: DataFrame, known: DataFrame | None) -> DataFrame:
        if known is not None:
            rows = rows.unionByName(known.select("host", "shard", F.lit(0).alias("kind"), "h", *nothing))
        return rows.repartition("host", "shard").sortWithinPartitions("host", "shard", "kind", "h", "page_id", "url", "row")

    def split(rows) -> tuple[np.ndarray, list]:
        known = np.array([r[1] for r in rows if r[0] == 0], np.int64)
        return known, [(*r[2:7], unpacked(r[7]), unpacked(r[8]), *r[9:]) for r in rows if r[0] == 1]

    def held(rows, only_outside: bool):
        words, owner, counts, place = _load([(r[3], r[4], r[5], r[6]) for r in rows], only_outside)
        return TokenStreams(words, owner, depth, counts), words, place

    def offer(batches):
        def found():
            for (host, _), rows in by_key(batches, 2):
                _, rows = split(rows)
                array, _, _ = held(rows, True)
                # a substring that ``need`` pages of the host hold is held by this many in one of its shards
                _, hashes, _ = array.windows(max(1, -(-rows[0][8] // rows[0][7])))
                for h in hashes.tolist():
                    yield host, h

        yield from record_batches(found(), {"host": _S, "h": _N})

    def count(batches):
        def found():
            for (host, _), rows in by_key(batches, 2):
                known, rows = split(rows)
                if len(rows) and len(known):
                    array, _, _ = held(rows, True)
                    _, hashes, n = array.windows(1)
                    here = np.isin(hashes, known)
                    for h, p in zip(hashes[here].tolist(), n[here].tolist(), strict=True):
                        yield host, h, p, rows[0][8], rows[0][7]

        yield from record_batches(found(), {"host": _S, "h": _N, "pages": _N, "need": _N, "shards": _N})

    def unique(batches):
        def texts():
            for _, rows in by_key(batches, 2):
                known, rows = split(rows)
                if not rows:
                    continue
                array, words, place = held(rows, False)
                need = rows[0][8] or _need(len({r[3] for r in rows if r[5] or r[6]}), min_pages, min_share)
                # in a host of several shards the pages of one don't decide: its shards' counts were summed before
                masks = array.covered(need if rows[0][7] is None else 1 << 60, known)
                kept: dict[int, list[str]] = {}
                covers: dict[int, int] = {}
                for w, mask, at in zip(words, masks, place, strict=True):
                    if at is None:
                        continue
                    covers[at[0]] = covers.get(at[0], 0) + int(mask.sum())
                    if not mask.any():
                        kept.setdefault(at[0], []).append(rows[at[0]][5][at[1]])
                    elif not mask.all():
                        kept.setdefault(at[0], []).append(" ".join([x for x, m in zip(w, mask, strict=True) if not m]))
                of: dict[str, int] = {}
                for k, r in enumerate(rows):
                    k = of.setdefault(r[3], k)
                    yield r[0], r[1], r[2], " ".join(kept.get(k, [])), r[9], covers.get(k, 0)

        yield from record_batches(texts(), _TEXT, 500)

    known = None
    if sharded:
        # what stands outside marked articles decides; the articles themselves stay where they are
        sides = pages.where("shards IS NOT NULL").withColumns({"own": F.when(~F.col("marked"), F.col("own")), "url": F.lit(None).cast("string")})
        offered = grouped(sides, None).mapInArrow(tidy("html", offer), "host STRING, h BIGINT").distinct()
        every = offered.join(side, "host").select("host", "h", F.explode(F.sequence(F.lit(0).cast("long"), F.col("shards") - 1)).alias("shard"))
        counted = grouped(sides, materialize(every, "windows")).mapInArrow(tidy("html", count), "host STRING, h BIGINT, pages BIGINT, need BIGINT, shards BIGINT")
        often = counted.groupBy("host", "h").agg(F.sum("pages").alias("pages"), F.max("need").alias("need"), F.max("shards").alias("shards")).where("pages >= need")
        known = materialize(often.select("host", "h", F.explode(F.sequence(F.lit(0).cast("long"), F.col("shards") - 1)).alias("shard")), "often")
    # where the shards' sums have decided, a shard needs no more than its pages' own blocks
    pages = pages.withColumn("rest", F.when(F.col("shards").isNull(), F.col("rest")))

    def texts(rows: DataFrame) -> DataFrame:
        return grouped(rows, known).mapInArrow(tidy("html", unique), _TEXT_DDL)

    copies = streams.where("copy_of IS NOT NULL").select("page_id", "url", "row", "n_tokens", "copy_of")
    if copies.isEmpty():
        return texts(pages)
    # copies take the text of the page that they name: the few shards with such pages are worked on once more
    named = materialize(copies.select("copy_of").distinct(), "copied")
    keyed = pages.withColumn("key", F.xxhash64("host", "shard"))
    some = materialize(by_id_filter(keyed.select("key", "row"), "row", named, named.count()).join(named.hint("merge"), F.col("row") == F.col("copy_of")).select("key").distinct(), "copied-shards")
    again = texts(by_id_filter(keyed, "key", some, some.count()).drop("key"))
    told = by_id_filter(again.select(F.col("row").alias("copy_of"), "text", "n_covered"), "copy_of", named, named.count())
    return texts(pages).unionByName(copies.join(told, "copy_of").drop("copy_of"))


def main_text(pages: DataFrame, report: bool = False, **how) -> DataFrame:
    """One row per page: page_id, url, text, n_chars; with ``report`` also n_tokens, the tokens that show, and n_covered, those
    of the article that the array covers."""
    texts = unique_runs(materialize(page_streams(pages), "page-streams", "zstd"), **how)
    out = texts.select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"), "n_tokens", "n_covered")
    return out if report else out.drop("n_tokens", "n_covered")
