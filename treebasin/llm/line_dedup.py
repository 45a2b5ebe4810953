"""Near-equal lines by a segment-partition edit join."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.llm.common import key_filter, passes_filter
from treebasin.llm.substring_dedup import PART_BYTES
from treebasin.operators.components import connected_components
from treebasin.session import materialise

#: Most edits between linked lines by the characters of the shorter one: (from, edits). Below the first only equal lines link.
BANDS = ((6, 1), (16, 2), (200, 3))
#: Characters of a batch of lines, and candidate pairs looked at in one step.
BATCH_CHARS, BLOCK = 2_000_000, 1 << 20
_BASE = 0x9E3779B97F4A7C15
_WIRE = "p int, keys binary, ids binary, bags binary"
Bands = tuple[tuple[int, int], ...]


def within_edits(a: str, b: str, most: int) -> bool:
    """Whether the edit distance is at most ``most``: bit-parallel over a diagonal band of ``2 * most + 2`` cells.

    What both share at either end is cut off first. Each bit vector holds one column's band: its top bit is the row
    ``most`` below the diagonal. The score follows that bit until it meets the last row, then runs along the last row.
    """
    if len(a) < len(b):
        a, b = b, a
    if len(a) - len(b) > most:
        return False
    lo, hi, ends = 0, len(b), len(a) - len(b)
    while lo < hi and a[lo] == b[lo]:
        lo += 1
    while hi > lo and a[hi - 1 + ends] == b[hi - 1]:
        hi -= 1
    a, b = a[lo : hi + ends], b[lo:hi]
    if len(a) <= most:
        return True
    width = 2 * most + 2
    mask, low_diagonal, last_row = (1 << width) - 1, 1 << (width - 1), 1 << (width - 2)
    up, down, score = mask & -1 << (width - most - 1), 0, most
    places: dict[str, int] = {}
    for i, ch in enumerate(a):
        places[ch] = places.get(ch, 0) | 1 << (i + width)
    limit = 2 * most + len(b) - len(a)
    for j, ch in enumerate(b):
        eq = places.get(ch, 0) >> (j + most + 1) & mask
        diag = (((eq & up) + up ^ up) | eq | down) & mask
        right_up = (down | ~(diag | up)) & mask
        right_down = diag & up
        if j < len(a) - most:
            score += not diag & low_diagonal
        else:
            score += bool(right_up & last_row) - bool(right_down & last_row)
            last_row >>= 1
        if score > limit:
            return False
        diag >>= 1
        up = (right_down | ~(diag | right_up)) & mask
        down = diag & right_up
    return score <= most


def edit_distance(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def _keys(lines: list[str], edits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For a batch of lines: segment and probe keys, the line of each, and each line's bag of characters.

    A line of length l is cut into ``edits + 1`` even segments. A line of length L probes every length l from
    L - edits to L, for segment i the substrings that start no further from it than i - 1 places to either side on the left count
    and ``edits`` + 1 - i on the right count. The lowest bit of a key tells a probe.
    """
    text = np.frombuffer("".join(lines).encode("utf-32-le"), np.uint32)
    n = np.array([len(x) for x in lines])
    start = np.cumsum(n) - n
    up = np.concatenate(([np.uint64(1)], np.cumprod(np.full(len(text), _BASE, np.uint64))))
    down = np.concatenate(([np.uint64(1)], np.cumprod(np.full(len(text), pow(_BASE, -1, 1 << 64), np.uint64))))
    spread = (text.astype(np.uint64) + np.uint64(1)) * np.uint64(0xD6E8FEB86659FD93)
    spread ^= spread >> np.uint64(32)
    sums = np.concatenate(([np.uint64(0)], np.cumsum(spread * up[:-1], dtype=np.uint64)))

    def hashed(at: np.ndarray, size: np.ndarray, length: np.ndarray, i: int, probe: int) -> np.ndarray:
        w = (sums[at + size] - sums[at]) * down[at]
        w ^= (length * (edits + 1) + i).astype(np.uint64) * np.uint64(0xA24BAED4963EE407)
        w ^= w >> np.uint64(31)
        w *= np.uint64(0xBF58476D1CE4E5B9)
        w ^= w >> np.uint64(29)
        return w & ~np.uint64(1) | np.uint64(probe)

    keys, owners, parts = [], [], edits + 1
    for gap in range(edits + 1):
        length = n - gap
        short, longer = length // parts, length % parts  # the last ``longer`` segments have one character more
        for i in range(parts):
            size = short + (i >= parts - longer)
            first = i * short + np.maximum(0, i - (parts - longer))
            if gap == 0:
                keys.append(hashed(start + first, size, length, i, 0))
                owners.append(np.arange(len(n)))
            low = np.maximum(np.maximum(0, first - i), first + gap - (edits - i))
            high = np.minimum(np.minimum(n - size, first + i), first + gap + (edits - i))
            for shift in range(2 * edits + 1):
                at = low + shift
                ok = np.flatnonzero((at <= high) & (size > 0))
                if len(ok):
                    keys.append(hashed((start + at)[ok], size[ok], length[ok], i, 1))
                    owners.append(ok)
    bucket = (text * np.uint32(0x9E3779B1)) >> np.uint32(28)
    line = np.repeat(np.arange(len(n)), n)
    counts = np.bincount(line * 16 + bucket, minlength=16 * len(n)).reshape(-1, 16).astype(np.uint64) & np.uint64(15)
    bags = (counts << (np.arange(16, dtype=np.uint64) * np.uint64(4))[None, :]).sum(1, dtype=np.uint64)
    return np.concatenate(keys), np.concatenate(owners), bags


def reach(bands: Bands) -> list[tuple[int, float, int]]:
    """(from, to, edits) of the lines that each band compares: a longer partner may lie in the next band."""
    ends = [start - 1 + edits for (_, edits), (start, _) in zip(bands, bands[1:], strict=False)]
    return [(start, end, edits) for (start, edits), end in zip(bands, [*ends, float("inf")], strict=True)]


def edits_for(chars: int, bands: Bands = BANDS) -> int:
    """Most edits for a pair whose shorter line has so many characters."""
    return max((edits for start, edits in bands if chars >= start), default=0)


def _emit(parts: int, bands: Bands):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh64_intdigest

        seen: set[int] = set()
        wide = reach(bands)
        lines, ids, held = [[] for _ in wide], [[] for _ in wide], [0] * len(wide)

        def flush(b: int) -> pa.RecordBatch:
            keys, owners, bags = _keys(lines[b], wide[b][2])
            own = np.array(ids[b], np.uint64)
            lines[b], ids[b], held[b] = [], [], 0
            p = ((keys >> np.uint64(20)) % np.uint64(parts)).astype(np.int64)
            order = np.argsort(p, kind="stable")
            keys, owners = keys[order], owners[order]
            cuts = np.searchsorted(p[order], np.arange(parts + 1))
            rows = [(b * parts + k, keys[i:j].tobytes(), own[owners[i:j]].tobytes(), bags[owners[i:j]].tobytes()) for k, (i, j) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if i < j]
            kinds = [pa.int32(), pa.binary(), pa.binary(), pa.binary()]
            return pa.record_batch([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["p", "keys", "ids", "bags"])

        for batch in batches:
            for text in batch.column(0).to_pylist():
                for line in (text or "").split("\n"):
                    if len(line) < wide[0][0]:
                        continue
                    h = xxh64_intdigest(line.encode(), 42)
                    if h in seen:
                        continue
                    if len(seen) > 1_000_000:
                        seen.clear()
                    seen.add(h)
                    for b, (start, end, _) in enumerate(wide):
                        if start <= len(line) <= end:
                            lines[b].append(line)
                            ids[b].append(h)
                            held[b] += len(line) * (wide[b][2] - 1 or 1)
                            if held[b] >= BATCH_CHARS:
                                yield flush(b)
        for b in range(len(wide)):
            if lines[b]:
                yield flush(b)

    return run


def _bag_gap(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """A lower bound of twice the edits: how far sixteen character counts, kept modulo 16, are apart."""
    out = np.zeros(len(a), np.int64)
    for k in range(0, 64, 4):
        d = ((a >> np.uint64(k)) - (b >> np.uint64(k))) & np.uint64(15)
        out += np.minimum(d, np.uint64(16) - d).astype(np.int64)
    return out


def _candidates(parts: int, bands: Bands):
    """Hash partition side: index and probe entries of a band that meet on a key and whose bags allow its edits; each pair once."""

    def run(key: tuple, got: pa.Table) -> pa.Table:
        edits = bands[key[0].as_py() // parts][1]
        keys, ids, bags = (np.concatenate([np.frombuffer(b, np.uint64) for b in got[c].to_pylist()]) for c in ("keys", "ids", "bags"))
        order = np.lexsort((ids, keys))
        keys, ids, bags = keys[order], ids[order], bags[order]
        once = np.concatenate(([True], (keys[1:] != keys[:-1]) | (ids[1:] != ids[:-1])))
        keys, ids, bags = keys[once], ids[once], bags[once]
        base = keys & ~np.uint64(1)
        probes = np.flatnonzero(keys & np.uint64(1))
        lo, hi = np.searchsorted(keys, base[probes]), np.searchsorted(keys, base[probes] | np.uint64(1))
        sizes = hi - lo
        probes, lo, sizes = probes[sizes > 0], lo[sizes > 0], sizes[sizes > 0]
        ends = np.cumsum(sizes)
        found = np.empty((2, 0), np.uint64)
        for at in range(0, int(ends[-1]) if len(ends) else 0, BLOCK):
            k = np.arange(at, min(at + BLOCK, int(ends[-1])))
            row = np.searchsorted(ends, k, "right")
            index = lo[row] + k - (ends[row] - sizes[row])
            probe = probes[row]
            near = (ids[index] != ids[probe]) & (_bag_gap(bags[index], bags[probe]) <= 2 * edits)
            a, b = ids[index[near]], ids[probe[near]]
            found = np.unique(np.concatenate((found, np.stack((np.minimum(a, b), np.maximum(a, b)))), axis=1), axis=1)
        return pa.table({"a": pa.array(found[0].view(np.int64)), "b": pa.array(found[1].view(np.int64)), "most": pa.array(np.full(found.shape[1], edits, np.int32))})

    return run


def near_lines(docs: DataFrame, text_col: str = "text", bands: Bands = BANDS) -> DataFrame:
    """(a, b): ids of different lines that are at most so many edits apart as the shorter one's band allows, each pair once.

    The id of a line is Spark's xxhash64 of its text. Lines that lie within the edits share a whole segment at a place the
    probes reach. Entries move packed, about 24 bytes each; only the texts of candidates move.
    """
    size = docs.agg(F.coalesce(F.sum(F.octet_length(text_col)), F.lit(0))).first()[0]
    parts = max(4, -(-int(size) // PART_BYTES))
    pairs = docs.select(F.col(text_col).alias("body")).mapInArrow(_emit(parts, bands), _WIRE).groupBy("p").applyInArrow(_candidates(parts, bands), "a long, b long, most int")
    pairs = materialise(pairs.groupBy("a", "b").agg(F.max("most").alias("most")), "candidates")
    wanted = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct()
    lines = docs.select(F.explode(F.split(F.col(text_col), "\n")).alias("line")).where(F.char_length("line") >= bands[0][0]).withColumn("id", F.xxhash64("line"))
    lines = passes_filter(lines, F.col("id"), key_filter(wanted, F.col("id")), "maybe").where("maybe").select("id", "line")
    texts = lines.join(wanted, "id", "left_semi").groupBy("id").agg(F.first("line").alias("line"))
    texts = materialise(texts, "lines")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            near = [within_edits(x.as_py(), y.as_py(), most.as_py()) for x, y, most in zip(batch.column(2), batch.column(3), batch.column(4), strict=True)]
            yield batch.filter(pa.array(near, pa.bool_())).select(["a", "b"])

    both = pairs.join(texts.select(F.col("id").alias("a"), F.col("line").alias("x")), "a").join(texts.select(F.col("id").alias("b"), F.col("line").alias("y")), "b")
    return materialise(both.select("a", "b", "x", "y", "most").mapInArrow(verify, "a long, b long"), "near")


def line_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", bands: Bands = BANDS) -> DataFrame:
    """One row per non-empty line: id, line_no (from 0), class_doc_id, class_line_no, n_links, kept.

    Lines are parted by line feeds. Lines within the edits of the shorter one's band are linked; below the first band only equal ones are. A
    class is what links reach; it is named by its first line in order of (id, line_no), the one that stays. ``n_links``
    counts the different lines a line is linked to. Null and empty texts have no lines. A null id sorts first.
    """
    near = near_lines(docs, text_col, bands)
    classes = connected_components(near, "a", "b")
    ends = near.select(F.col("a").alias("id")).unionByName(near.select(F.col("b").alias("id")))
    known = classes.join(ends.groupBy("id").agg(F.count(F.lit(1)).alias("n_links")), classes["node"] == F.col("id")).select("node", "component", "n_links")
    lines = docs.select(F.col(id_col).alias("id"), F.posexplode(F.split(F.coalesce(F.col(text_col), F.lit("")), "\n")).alias("line_no", "line"))
    lines = lines.where("line <> ''").select("id", F.col("line_no").cast("long").alias("line_no"), F.xxhash64("line").alias("node"))
    lines = materialise(lines.join(known, "node", "left").select("id", "line_no", F.coalesce("component", "node").alias("class"), F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links")), "line-classes")
    first = lines.groupBy("class").agg(F.min(F.struct("id", "line_no")).alias("first"))
    out = lines.join(first, "class")
    return out.select(
        F.col("id").alias(id_col), "line_no", F.col("first.id").alias("class_doc_id"), F.col("first.line_no").alias("class_line_no"), "n_links",
        F.struct("id", "line_no").eqNullSafe(F.col("first")).alias("kept"),
    )
