"""Main text of web pages: block structure, and a suffix array over the token streams of each host's pages."""

from __future__ import annotations

import html
import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.llm.common import key_filter
from treebasin.llm.substring_dedup import _BASES, _hashes, _planes, _Roller, _unplanes, _Words
from treebasin.session import materialise

# Element names and name parts that mark what is not main text.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
RAW = set("script style textarea title noscript template iframe svg math canvas object select xmp noembed noframes".split())
DROPPED = set("nav footer aside form head button dialog menu".split())
BLOCK = set(
    "address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 "
    "head header hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split()
)
HEADINGS = set("h1 h2 h3 h4 h5 h6".split())
MARKED = set(
    "ad ads advert adverts advertisement advertising banner sponsor sponsored promo promotion cookie cookies consent gdpr notice notices popup "
    "modal overlay newsletter subscribe signup login share sharing social sidebar menu nav navbar navigation breadcrumb breadcrumbs footer "
    "header masthead comment comments disqus respond reply replies related recommended pagination pager widget toolbar search complementary "
    "contentinfo alert".split()
)

_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*+>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*+)((?:[^>\"']|\"[^\"]*+\"|'[^']*+')*+)>", re.S)
_ATTR = re.compile(r"([a-zA-Z_:][\w:.-]*+)(?:\s*+=\s*+(?:\"([^\"]*+)\"|'([^']*+)'|([^\s\"'>]++)))?")
_HIDDEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden", re.I)
#: Places of a block, the better first.
ARTICLE, MAIN, OPEN, MARKED_OFF = 0, 1, 2, 3
#: Page bytes that one suffix array takes, about; bits of the filter of repeated runs, and runs up to which a counted table goes to every task instead.
GROUP_BYTES, FILTER_BITS, EXACT_RUNS = 8 << 20, 1 << 24, 1 << 20


def _says(attrs: str) -> tuple[bool, bool, bool]:
    """Of a start tag: whether its names mark what is not main text, whether only as a header, whether it is the main text."""
    if "=" not in attrs and "hidden" not in attrs:
        return False, False, False
    got = {m[1].lower(): (m[2] or m[3] or m[4] or "") for m in _ATTR.finditer(attrs)}
    if "hidden" in got or got.get("aria-hidden") == "true" or _HIDDEN.search(got.get("style", "")):
        return True, False, False
    parts = set(re.split(r"[^a-z]+", " ".join(got.get(k, "") for k in ("class", "id", "role")).lower()))
    marks = parts & MARKED
    return bool(marks), marks == {"header"}, got.get("role") == "main" or got.get("itemprop") == "articleBody"


def blocks(page: str | None) -> list[tuple[int, str]]:
    """(place, text) of every block in page order; what is marked as boilerplate has a place of its own."""
    page = page or ""
    out: list[tuple[int, str]] = []
    stack: list[tuple[str, int, int]] = []  # tag, 0 kept / 1 header / 2 dropped, place
    held: list[str] = []
    off: list[str] = []
    heading = 0

    def flush() -> None:
        for pieces, place in ((held, stack[-1][2] if stack else OPEN), (off, MARKED_OFF)):
            if pieces:
                text = " ".join(html.unescape("".join(pieces)).split())
                pieces.clear()
                if text:
                    out.append((place, text))

    at, end = 0, len(page)
    while at < end:
        m = _TAG.search(page, at)
        state = stack[-1][1] if stack else 0
        piece = page[at : m.start() if m else end]
        if piece:
            (held if state == 0 or state == 1 and heading else off).append(piece)
        if not m:
            break
        at = m.end()
        if m[2] is None:
            continue
        tag = m[2].lower()
        if m[1]:
            if tag in BLOCK:
                flush()
            if tag in HEADINGS:
                heading = 0
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == tag:
                    del stack[k:]
                    break
            continue
        if tag == "br":
            for pieces in (held, off):
                if pieces:
                    pieces.append(" ")
            continue
        if tag in BLOCK:
            flush()
            while stack and stack[-1][0] == "p":
                stack.pop()
            heading = 0
        if tag in RAW:
            close = re.compile(rf"</{tag}\b[^>]*>", re.I).search(page, at)
            at = close.end() if close else end
            continue
        if tag in VOID:
            continue
        if tag in HEADINGS:
            heading = 1
        marked, only_header, main = _says(m[3])
        _, state, place = stack[-1] if stack else ("", 0, OPEN)
        if tag == "article":
            place = ARTICLE
        elif main or tag == "main":
            place = min(place, MAIN)
        if tag in DROPPED or marked and not only_header:
            state = 2
        elif tag == "header" or marked:
            state = max(state, 1 if place == ARTICLE else 2)
        if tag in BLOCK or state != (stack[-1][1] if stack else 0) or main:
            stack.append((tag, state, place))
    flush()
    return out


def repeated_grams(streams: list[np.ndarray], size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Suffix array over the concatenated token streams, ordered on the first ``size`` tokens (a power of two).

    Returns (position, class, stream) of every place with ``size`` tokens left in its stream; equal substrings share a
    class. Prefix doubling; streams end in a token of their own, so no substring runs over an end.
    """
    lengths = np.array([len(s) for s in streams])
    joined = np.concatenate([np.append(s, np.uint64(0)) for s in streams])
    owner = np.repeat(np.arange(len(streams)), lengths + 1)
    ends = np.cumsum(lengths + 1) - 1

    def ranked(keys: np.ndarray) -> np.ndarray:
        order = np.argsort(keys)
        out = np.empty(len(keys), np.int64)
        got = keys[order]
        out[order] = np.concatenate(([0], got[1:] != got[:-1])).cumsum()
        return out

    rank, n, k = ranked(joined), len(joined), 1
    rank[ends] = n + np.arange(len(ends))
    while k < size:
        second = np.zeros(n, np.int64)
        second[: n - k] = rank[k:] + 1
        rank = ranked(rank * (2 * n + 2) + second)
        k *= 2
    at = np.flatnonzero(np.arange(n) + size <= ends[owner])
    return at, rank[at], owner[at]


#: Fixed pattern: the host of an address.
HOST = r"^(?:[a-zA-Z][A-Za-z0-9_+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]*)"


def _main(page: str | None) -> tuple[bool, list[str], list[str]]:
    """Whether a page declares no main part, the blocks of its best place, and all its other blocks."""
    found = blocks(page)
    best = min((p for p, _ in found), default=OPEN)
    best = min(best, OPEN)
    return best == OPEN, [t for p, t in found if p == best], [t for p, t in found if p != best]


def _own(grams: np.ndarray, host: np.ndarray | int) -> np.ndarray:
    """Runs told apart by host."""
    w = grams ^ (np.asarray(host).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    w ^= w >> np.uint64(31)
    w *= np.uint64(0xBF58476D1CE4E5B9)
    return w ^ w >> np.uint64(29)


def _runs(texts: list[str], size: int, seen: _Words, roll: _Roller) -> np.ndarray:
    return roll(_hashes(" ".join(texts).encode(), seen), size)


_PAGES = "bucket long, blob binary, lengths binary, hosts binary, marks binary"
_PACKED = "p int, grams binary, n binary, out binary, open binary"


def _pack(rows: Iterator[tuple[int, int, bool, bool, list[str], list[str]]]) -> Iterator[tuple]:
    """Rows of ``_PAGES``: the pages of one bucket with their texts in one compressed piece."""
    by: dict[int, list] = {}
    for bucket, host, split, open_, texts, rest in rows:
        by.setdefault(bucket, []).append((host, split + 2 * open_, " ".join(texts).encode(), " ".join(rest).encode()))
    for bucket, got in by.items():
        raw = b"".join(x for _, _, t, r in got for x in (t, r))
        lengths = np.array([len(x) for _, _, t, r in got for x in (t, r)], np.int64)
        yield bucket, pa.compress(raw, "zstd", asbytes=True), lengths.tobytes(), np.array([g[0] for g in got], np.int64).tobytes(), bytes(g[1] for g in got)


def host_runs(got: pa.Table, size: int, parts: int, least: int) -> pa.Table:
    """Repeated runs of a group of pages, packed by partition: run, pages that have it, pages that have it outside their main part, whether a page without a main part has it.

    One suffix array over the concatenated streams of all pages, main part and rest apart. Hosts that are in this group alone give only
    runs on ``least`` pages or more; of hosts that are split over groups, all runs go on to be summed. Counts stop at ``least``, which keeps sums above or below it.
    """
    host, marks, streams, seen = [], [], [], _Words()
    for blob, lengths, hosts, mark in zip(*(got[c].to_pylist() for c in ("blob", "lengths", "hosts", "marks")), strict=True):
        lengths = np.frombuffer(lengths, np.int64)
        raw, cuts = pa.decompress(blob, int(lengths.sum()), "zstd", asbytes=True), np.concatenate(([0], np.cumsum(lengths))).tolist()
        streams += [_hashes(raw[i:j], seen) for i, j in zip(cuts[:-1], cuts[1:], strict=True)]
        host.append(np.frombuffer(hosts, np.int64))
        marks.append(np.frombuffer(mark, np.uint8))
    host, marks = np.concatenate(host), np.concatenate(marks)
    at, cls, owner = repeated_grams(streams, size)
    empty = pa.table([pa.array([], pa.int32()), *[pa.array([], pa.binary())] * 4], names=["p", "grams", "n", "out", "open"])
    if not len(at):
        return empty
    place = np.empty(len(host), np.int64)
    by_host = np.argsort(host, kind="stable")
    place[by_host] = np.arange(len(host))  # pages in order of host, so that a class's pages of one host lie together
    host, marks = host[by_host], marks[by_host]
    pages = len(host)
    seen_at = np.sort((cls * pages + place[owner // 2]) * 2 + 1 - owner % 2)  # class, page, outside first
    pair, first = seen_at >> 1, np.concatenate(([True], (seen_at[1:] >> 1) != (seen_at[:-1] >> 1)))
    pair, outside = pair[first], (seen_at[first] & 1) == 0
    kind, page = pair // pages, pair % pages
    start = np.flatnonzero(np.concatenate(([True], (kind[1:] != kind[:-1]) | (host[page][1:] != host[page][:-1]))))
    n, out, open_ = (np.minimum(np.add.reduceat(x.astype(np.int64), start), least).astype(np.uint8) for x in (np.ones(len(pair)), outside, marks[page] >> 1))
    keep = np.flatnonzero((n >= least) | (marks[page[start]] & 1 == 1))
    if not len(keep):
        return empty
    spot = np.empty(int(cls.max()) + 1, np.int64)
    spot[cls] = at
    joined = np.concatenate([np.append(s, np.uint64(0)) for s in streams])
    grams = _own(_Roller(_BASES[0])(joined, size)[spot[kind[start[keep]]]], host[page[start[keep]]]) >> np.uint64(8)
    n, out, open_ = n[keep], out[keep], open_[keep]
    by = np.argsort(grams)
    grams, n, out, open_ = grams[by], n[by], out[by], open_[by]
    p = (grams * np.uint64(parts) >> np.uint64(56)).astype(np.int64) if parts < 256 else (grams % np.uint64(parts)).astype(np.int64)
    order = np.argsort(p, kind="stable")
    cuts = np.searchsorted(p[order], np.arange(parts + 1))
    rows = []
    for k, (i, j) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
        if i < j:
            o = order[i:j]
            rows.append((k, _planes(grams[o]), *(c[o].tobytes() for c in (n, out, open_))))
    return pa.table([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), [pa.int32(), *[pa.binary()] * 4], strict=True)], names=["p", "grams", "n", "out", "open"])


def summed_runs(got: pa.Table, least: int) -> pa.Table:
    """(gram, anywhere, outside): runs that enough pages of a host have, outside their main parts, or anywhere if some page has no main part."""
    grams = np.concatenate([_unplanes(b) for b in got["grams"].to_pylist()])
    n, out, open_ = (np.concatenate([np.frombuffer(b, np.uint8) for b in got[c].to_pylist()]).astype(np.int64) for c in ("n", "out", "open"))
    order = np.argsort(grams, kind="stable")
    at = np.flatnonzero(np.concatenate(([True], grams[order][1:] != grams[order][:-1])))
    n, out, open_ = (np.add.reduceat(c[order], at) for c in (n, out, open_))
    anywhere, outside = (n >= least) & (open_ > 0), out >= least
    keep = anywhere | outside
    return pa.table({"gram": pa.array(grams[order][at][keep].astype(np.int64)), "anywhere": pa.array(anywhere[keep]), "outside": pa.array(outside[keep])})


def uncovered(texts: list[str], runs: np.ndarray, known: np.ndarray, size: int) -> list[str]:
    """Blocks without what the known runs cover: whole blocks, also together with their neighbours, and runs within a block."""
    words = [t.split() for t in texts]
    n = [len(w) for w in words]
    hit = np.flatnonzero(np.isin(runs, known))
    block = np.repeat(np.arange(len(n)), n)
    inside = hit[block[hit] == block[hit + size - 1]]

    def covered(starts: np.ndarray) -> np.ndarray:
        gone = np.zeros(len(block) + 1, np.int64)
        np.add.at(gone, starts, 1)
        np.add.at(gone, starts + size, -1)
        return np.cumsum(gone)[:-1] > 0

    whole, own = covered(hit), covered(inside)
    kept, a = [], 0
    for w, k in zip(words, n, strict=True):
        left = "" if whole[a : a + k].all() else " ".join(x for x, c in zip(w, own[a : a + k], strict=True) if not c)
        a += k
        if left:
            kept.append(left)
    return kept


def repeated_runs(pages: DataFrame, size: int = 8, min_pages: int = 3, group_bytes: int = GROUP_BYTES) -> DataFrame:
    """(gram, anywhere, outside) over all pages (id, host, html): what the suffix arrays of the hosts find repeated."""
    if not 0 < min_pages < 256:
        raise ValueError("min_pages is from 1 to 255")
    bytes_ = F.coalesce(F.octet_length("html"), F.lit(0)).cast("long")
    hosts = pages.groupBy("host").agg(F.sum(bytes_).alias("bytes"))
    total = int(hosts.agg(F.coalesce(F.sum("bytes"), F.lit(0))).first()[0])
    groups = max(1, -(-total // group_bytes))
    large = hosts.where(F.col("bytes") > group_bytes).select("host", F.ceil(F.col("bytes") / group_bytes).alias("shares"))  # at most ``groups`` rows
    dealt = pages.join(F.broadcast(large), "host", "left").withColumn("split", F.col("shares").isNotNull())
    share = F.pmod(F.xxhash64("id", "html"), F.coalesce("shares", F.lit(1)))
    dealt = dealt.select("host", "html", "split", F.pmod(F.xxhash64("host", F.when(F.col("split"), share)), F.lit(2 * groups)).alias("bucket"))

    def streams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            host, page, split, bucket = (batch.column(k).to_pylist() for k in range(4))
            made = list(_pack((b, h, s, *_main(x)) for h, x, s, b in zip(host, page, split, bucket, strict=True)))
            if made:
                kinds = [pa.int64(), *[pa.binary()] * 4]
                yield pa.record_batch([pa.array(c, k) for c, k in zip(zip(*made, strict=True), kinds, strict=True)], ["bucket", "blob", "lengths", "hosts", "marks"])

    packed = dealt.mapInArrow(streams, _PAGES).groupBy("bucket").applyInArrow(lambda got: host_runs(got, size, groups, min_pages), _PACKED)
    return packed.groupBy("p").applyInArrow(lambda got: summed_runs(got, min_pages), "gram long, anywhere boolean, outside boolean")


def extract_main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", size: int = 8, min_pages: int = 3, group_bytes: int = GROUP_BYTES) -> DataFrame:
    """One row per page: id, url, text (blocks joined by two line feeds; empty if none), n_chars.

    Blocks that structure marks as menus, headers, footers, sidebars, notices, adverts, forms, comments, scripts or
    styles go. A page that declares an article keeps its article's blocks, one that declares a main part keeps that.
    All pages go through the suffix arrays of their host: their token streams are concatenated and runs of ``size`` tokens on
    ``min_pages`` distinct pages are found. Of a page without a declared part, all that such runs cover leaves; of a declared
    part, what is covered by runs that ``min_pages`` pages have outside their declared parts, as paragraphs may
    repeat between articles but page furniture lies outside them as well. Covered blocks go whole, also together with their neighbours, and runs go from within a block.

    Pages lie in groups of about ``group_bytes``; a host with more is split, and what its groups find is summed, so the result does not
    depend on the dealing. Up to a counted ``EXACT_RUNS``, repeated runs go to every task; beyond, they reach the pages as a filter of
    fixed size, and only pages that it stops are joined with the runs.

    Null html is an empty page; null or odd urls share the host "". Repeated rows are pages of their own.
    """
    url = F.col(url_col).cast("string")
    host = F.xxhash64(F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), HOST, 1)))
    raw = pages.select(F.col(id_col).cast("long").alias("id"), url.alias("url"), F.col(html_col).cast("string").alias("html"), host.alias("host"))
    repeated = materialise(repeated_runs(raw, size, min_pages, group_bytes), "runs")
    n_runs = repeated.count()
    sc = raw.sparkSession.sparkContext

    def known_of(grams: np.ndarray, table: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(table, grams), len(table) - 1)
        return grams[table[at] == grams]

    def own_runs(texts: list[str], seen: _Words, roll: _Roller, at: int) -> np.ndarray:
        return (_own(_runs(texts, size, seen, roll), at) >> np.uint64(8)).view(np.int64)

    def finished(batches: Iterator[pa.RecordBatch], known: Callable[[np.ndarray, bool, object], np.ndarray], pages_in: bool) -> Iterator[pa.RecordBatch]:
        """The last step, over raw pages or over held ones with the runs they were joined with."""
        seen, roll = _Words(), _Roller(_BASES[0])
        for batch in batches:
            made = []
            for row in zip(*(batch.column(k).to_pylist() for k in range(batch.num_columns)), strict=True):
                page_id, address, at = row[:3]
                open_, texts = _main(row[3])[:2] if pages_in else row[3:5]
                runs = own_runs(texts, seen, roll, at)
                told = known(runs, open_, row[-1])
                made.append((page_id, address, "\n\n".join(uncovered(texts, runs, told, size) if len(told) else texts)))
            if made:
                yield pa.record_batch([pa.array(c, k) for c, k in zip(zip(*made, strict=True), [pa.int64(), pa.string(), pa.string()], strict=True)], ["id", "url", "text"])

    out = "id long, url string, text string"
    if n_runs <= EXACT_RUNS:
        rows = repeated.collect()  # at most EXACT_RUNS, by count
        tables = [np.sort(np.array([r["gram"] for r in rows if r[which]], np.int64)) for which in ("outside", "anywhere")]
        shared = sc.broadcast(tables)

        def told(runs: np.ndarray, open_: bool, _: object) -> np.ndarray:
            table = shared.value[int(open_)]
            return known_of(runs, table) if len(table) else table

        done = raw.select("id", "url", "host", "html").mapInArrow(lambda batches: finished(batches, told, True), out)
        return done.select(F.col("id").alias(id_col), F.col("url").alias(url_col), "text", F.char_length("text").cast("long").alias("n_chars"))

    wanted = repeated.select(F.explode(F.array_compact(F.array(F.when(F.col("outside"), F.col("gram")), F.when(F.col("anywhere"), -F.col("gram") - 1)))).alias("gram"))
    bits = np.zeros(FILTER_BITS // 8, np.uint8)
    for row in key_filter(wanted, F.col("gram"), FILTER_BITS).collect():  # at most FILTER_BITS bits
        bits[row["_row"] * 4096 : row["_row"] * 4096 + len(row["_map"])] = np.frombuffer(row["_map"], np.uint8)
    shared = sc.broadcast(bits)

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shared.value
        seen, roll = _Words(), _Roller(_BASES[0])
        for batch in batches:
            made = []
            for page_id, address, at, page in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                open_, texts, _ = _main(page)
                spot = own_runs(texts, seen, roll, at)
                spot = np.mod(-spot - 1 if open_ else spot, FILTER_BITS)
                hit = bool((known[spot >> 3] >> (spot & 7).astype(np.uint8) & 1).any())
                made.append((page_id, address, at, open_, hit, texts))
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.bool_(), pa.bool_(), pa.list_(pa.string())]
            if made:
                yield pa.record_batch([pa.array(c, k) for c, k in zip(zip(*made, strict=True), kinds, strict=True)], ["id", "url", "host", "open", "hit", "texts"])

    def runs_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, roll = _Words(), _Roller(_BASES[0])
        for batch in batches:
            for key, at, open_, texts in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                grams = np.unique(own_runs(texts, seen, roll, at))
                yield pa.record_batch([pa.array(np.full(len(grams), key, np.int64)), pa.array([open_] * len(grams), pa.bool_()), pa.array(grams)], ["key", "open", "gram"])

    found = raw.select("id", "url", "host", "html").mapInArrow(extract, "id long, url string, host long, open boolean, hit boolean, texts array<string>")
    held = materialise(found.where("hit").withColumn("key", F.xxhash64("id", "host", "open", "texts")), "held-pages")
    grams = held.select("key", "host", "open", "texts").mapInArrow(runs_of, "key long, open boolean, gram long")
    known = grams.join(repeated, "gram").where("if(open, anywhere, outside)").groupBy("key").agg(F.collect_set("gram").alias("grams"))
    joined = held.join(known, "key", "left").select("id", "url", "host", "open", "texts", "grams")
    stripped = joined.mapInArrow(lambda batches: finished(batches, lambda runs, open_, got: np.array(got or [], np.int64), False), out)
    done = found.where("not hit").select("id", "url", F.array_join("texts", "\n\n").alias("text")).unionByName(stripped)
    return done.select(F.col("id").alias(id_col), F.col("url").alias(url_col), "text", F.char_length("text").cast("long").alias("n_chars"))
