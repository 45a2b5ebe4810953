"""SimHash fingerprints, and their near pairs by self-joins of binary tries."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.operators.components import connected_components
from treebasin.operators.unions import Union
from treebasin.session import materialise

BITS = 64
#: Node pairs that one step of a traversal holds.
BLOCK = 1 << 17

_SPREAD = np.array([[(b >> k) & 1 for k in range(8)] for b in range(256)], np.uint8).view(np.uint64).ravel()


def _bit_counts(hashes: np.ndarray) -> np.ndarray:
    """How many of the 64-bit hashes set each bit. Eight counters of a byte lie in one word, so 255 hashes add at once."""
    total = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 255 * 512):
        part = hashes[at : at + 255 * 512]
        lanes = _SPREAD[part.view(np.uint8).reshape(-1, 8)]
        total += np.add.reduceat(lanes, np.arange(0, len(part), 255), axis=0).view(np.uint8).reshape(-1, BITS).sum(0, dtype=np.int64)
    return total


def print_of(hashes: np.ndarray) -> int:
    """A bit is 1 if set in over half the hashes; none have fingerprint zero."""
    ones = _bit_counts(hashes) * 2 > len(hashes)
    return int(np.packbits(ones, bitorder="little").view(np.uint64)[0])


def fingerprint(text: bytes | None, words_per_shingle: int = 3) -> int:
    """SimHash of a UTF-8 text: A-Z lower-cased, ASCII white space parts words, XXH64 with seed 42 of each shingle."""
    from xxhash import xxh64_intdigest as digest

    words = (text or b"").lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    last = min(words_per_shingle, len(words)) - 1
    spans = zip(starts[: len(words) - last].tolist(), ends[last:].tolist(), strict=True)
    hashes = np.array([digest(joined[a:b], 42) for a, b in spans], np.uint64)
    return print_of(hashes)


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words_per_shingle: int = 3) -> DataFrame:
    """(id, fp) per row of ``docs``, whole texts; null text has no words and so fingerprint zero."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [fingerprint(t.as_py(), words_per_shingle) for t in batch.column(1)]
            yield pa.record_batch([batch.column(0), pa.array(np.array(made, np.uint64).view(np.int64), pa.int64())], ["id", "fp"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("binary").alias("body"))
    return rows.mapInArrow(run, "id long, fp long")


def _distance(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count(a ^ b).astype(np.int64)


def _split(keys: np.ndarray, lo: np.ndarray, hi: np.ndarray, depth: int) -> np.ndarray:
    """Where the 1-child of each node begins: nodes are ranges of the sorted keys that agree above ``depth``."""
    bit = np.uint64(1) << np.uint64(BITS - 1 - depth)
    left, right = lo.copy(), hi.copy()
    while (open_ := left < right).any():
        mid = (left + right) >> 1
        one = (keys[np.minimum(mid, len(keys) - 1)] & bit) != 0
        right = np.where(open_ & one, mid, right)
        left = np.where(open_ & ~one, mid + 1, left)
    return left


def trie_links(keys: np.ndarray, roots: np.ndarray, budget: int, depth: int) -> np.ndarray:
    """Joins tries with themselves; for each key the smallest key index that links lead to.

    ``keys``: sorted within each trie; ``roots``: offsets of the tries (one more than there are), whose keys agree in
    the first ``depth`` bits. Pairs of nodes go down together: equal branches keep their differing bits, crossed ones
    add a bit, and a pair beyond ``budget`` is pruned. Where both nodes are small, their leaves are compared. Blocks of
    pairs lie on a stack, so memory follows the depth, not the number of pairs; pairs whose leaves
    are already joined add no work to the result.
    """
    sets = Union(len(keys))
    many = np.diff(roots) > 1
    lo, hi = roots[:-1][many], roots[1:][many]
    stack = [(depth, lo, hi, lo, hi, np.zeros(len(lo), np.int64))]
    while stack:
        depth, alo, ahi, blo, bhi, bits = stack.pop()
        if len(alo) > BLOCK:
            half = len(alo) // 2
            stack += [(depth, *(x[s] for x in (alo, ahi, blo, bhi, bits))) for s in (slice(None, half), slice(half, None))]
            continue
        na, nb = ahi - alo, bhi - blo
        small = (na * nb <= 64) | (depth >= BITS)
        if small.any():
            pick = np.flatnonzero(small)
            sizes = (na * nb)[pick]
            cuts = np.searchsorted(np.cumsum(sizes), np.arange(0, sizes.sum(), 1 << 20), "right")
            for part in np.split(pick, np.unique(cuts[cuts > 0])):
                n = (na * nb)[part]
                pair = np.repeat(part, n)
                k = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                a, b = alo[pair] + k // nb[pair], blo[pair] + k % nb[pair]
                near = (a < b) | (alo[pair] != blo[pair])
                a, b = a[near], b[near]
                near = _distance(keys[a], keys[b]) <= budget
                sets.link(a[near], b[near])
        go = ~small
        if not go.any():
            continue
        alo, ahi, blo, bhi, bits = (x[go] for x in (alo, ahi, blo, bhi, bits))
        same = alo == blo
        amid, bmid = _split(keys, alo, ahi, depth), _split(keys, blo, bhi, depth)
        children = [
            (alo, amid, blo, bmid, bits, True),
            (amid, ahi, bmid, bhi, bits, True),
            (alo, amid, bmid, bhi, bits + 1, True),
            (amid, ahi, blo, bmid, bits + 1, ~same),  # of a node and itself the mirrored pair is the same
        ]
        parts = []
        for cl, ch, dl, dh, d, ok in children:
            keep = (cl < ch) & (dl < dh) & (d <= budget) & ok & ~((cl == dl) & (ch - cl == 1))
            parts.append([x[keep] for x in (cl, ch, dl, dh, d)])
        stack.append((depth + 1, *(np.concatenate(x) for x in zip(*parts, strict=True))))
    return sets.parent


def near_links(prints: DataFrame, budget: int = 3) -> DataFrame:
    """(u, v): links that join all fingerprints within ``budget`` bits into the right components.

    ``prints`` has distinct ``fp`` and a node id ``node``. Two fingerprints within the budget agree in at least one of
    ``budget + 1`` blocks of bits, so each block in turn is put on top of a trie, and tries are cut at that depth into
    sub-tries, which are dealt over the cluster and joined with themselves. Each task returns one row at most per
    key and rotation: the smallest node that its links lead to. No pairs leave a task.
    """
    blocks = budget + 1
    width = BITS // blocks

    def rotated(r: int):
        fp = F.col("fp")
        return fp if r == 0 else F.shiftleft(fp, width * r).bitwiseOR(F.shiftrightunsigned(fp, BITS - width * r))

    dealt = prints.select("node", F.explode(F.array(*[F.struct(F.lit(r).alias("r"), rotated(r).alias("key")) for r in range(blocks)])).alias("k"))
    dealt = dealt.select("node", "k.r", "k.key").repartition("r", F.shiftrightunsigned("key", BITS - width))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = pa.Table.from_batches(batches) if (batches := list(batches)) else None
        if got is None or not got.num_rows:
            return
        node, r = got["node"].to_numpy(), got["r"].to_numpy().astype(np.uint64)
        key = got["key"].to_numpy().view(np.uint64)
        order = np.lexsort((key, r))
        node, r, key = node[order], r[order], key[order]
        top = key >> np.uint64(BITS - width)
        new = np.flatnonzero((np.diff(top) != 0) | (np.diff(r) != 0)) + 1
        roots = np.concatenate(([0], new, [len(key)]))
        to = trie_links(key, roots, budget, width)
        moved = np.flatnonzero(to != np.arange(len(to)))
        for at in range(0, len(moved), 1 << 16):
            part = moved[at : at + (1 << 16)]
            yield pa.record_batch([pa.array(node[part]), pa.array(node[to[part]])], ["u", "v"])

    return dealt.mapInArrow(run, "u long, v long")


def simhash_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", budget: int = 3, words_per_shingle: int = 3) -> DataFrame:
    """One row per input row: id, fingerprint (16 hex digits), component_id.

    Equal fingerprints are one node, named by their smallest id, so copies are never paired. ``component_id`` is the
    smallest id reachable over links of at most ``budget`` differing bits. Null and empty texts share fingerprint zero and link like
    others. Rows with a null id get fingerprint and component but name no component unless they are alone in it.
    """
    rows = materialise(fingerprints(docs, id_col, text_col, words_per_shingle), "fingerprints")
    nodes = rows.groupBy("fp").agg(F.min("id").alias("node"))
    links = near_links(nodes.where("node is not null"), budget)
    comps = connected_components(links)
    named = nodes.join(comps, "node", "left").select("fp", F.coalesce("component", "node").alias("component_id"))
    return rows.join(named, "fp").select(
        F.col("id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )
