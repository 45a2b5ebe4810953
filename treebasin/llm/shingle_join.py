"""Near copies by the Jaccard similarity of their word shingles.

The SimHash trie proposes pairs within its bit budget, an exact join over the rarest shingles all others; both kinds are
compared in full. A pair of similarity 0.8 lies about ten of 64 bits apart, which no budget that prunes a trie holds.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.llm.common import key_filter, passes_filter
from treebasin.llm.simhash_trie import near_links, print_of
from treebasin.llm.substring_dedup import PART_BYTES
from treebasin.operators.components import connected_components
from treebasin.session import discard, materialise

#: Least similarity as a fraction, so that the comparison stays in integers.
UP, DOWN = 4, 5
#: Shingles that one exchanged row holds at most, about.
CHUNK = 1 << 20
#: Bits of a set's bitmap (a multiple of 64).
SKETCH_BITS = 1024
_BASE = 0x9E3779B97F4A7C15


def shingles(text: bytes | None, words_per_shingle: int = 5) -> np.ndarray:
    """The sorted set of 64-bit shingle hashes. Words as in the fingerprint; a shorter text is one shingle, an empty one none."""
    from xxhash import xxh64_intdigest as digest

    words = (text or b"").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    one = np.array([digest(w, 42) for w in words], np.uint64)
    size = min(words_per_shingle, len(words))
    n = len(words) - size + 1
    h = np.full(n, size, np.uint64)
    for k in range(size):
        h = h * np.uint64(_BASE) + one[k : k + n]
        h ^= h >> np.uint64(29)
    return np.unique(h)


def _sets(words_per_shingle: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from hashlib import blake2b

        for batch in batches:
            texts = batch.column(1).cast(pa.binary())
            for at in range(0, batch.num_rows, 512):
                sets = [shingles(t.as_py(), words_per_shingle) for t in texts[at : at + 512]]
                prints = np.array([print_of(s) for s in sets], np.uint64).view(np.int64)
                found = [s.tobytes() for s in sets]
                nodes = [int.from_bytes(blake2b(f, digest_size=8).digest(), "little", signed=True) for f in found]
                yield pa.record_batch(
                    [batch.column(0)[at : at + 512], pa.array(nodes, pa.int64()), pa.array([len(f) // 8 for f in found], pa.int64()), pa.array(found, pa.binary()), pa.array(prints)],
                    ["id", "node", "n", "hashes", "fp"],
                )

    return run


def _deal(parts: int, kind: type):
    """Packs shingles by hash partition: of a chunk of sets, one row a partition, with the sets in it and how many shingles each has there.

    ``kind`` is the width in which the hashes travel; cut to 32 bits they may fall together within a partition, about one in a thousand.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        nodes, sets, held = [], [], 0

        def flush() -> pa.RecordBatch:
            h = np.concatenate(sets)
            known = np.array(nodes, np.int64)
            owner = np.repeat(np.arange(len(nodes), dtype=np.int32), [len(s) for s in sets])
            p = ((h >> np.uint64(32)) % np.uint64(parts)).astype(np.int32)
            order = np.argsort(p, kind="stable")
            h, owner = h[order].astype(kind), owner[order]
            cuts = np.searchsorted(p[order], np.arange(parts + 1))
            rows = []
            for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
                if a < b:
                    at = np.flatnonzero(np.diff(owner[a:b], prepend=-1))
                    counts = np.diff(at, append=b - a).astype(np.int32)
                    rows.append((k, h[a:b].tobytes(), known[owner[a:b][at]].tobytes(), counts.tobytes()))
            kinds = [pa.int32(), pa.binary(), pa.binary(), pa.binary()]
            return pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], ["p", "hashes", "owners", "counts"])

        for batch in batches:
            for node, raw in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                s = np.frombuffer(raw.as_py(), np.uint64)
                nodes.append(node)
                sets.append(s)
                held += len(s)
                if held >= CHUNK:
                    yield flush()
                    nodes, sets, held = [], [], 0
        if sets:
            yield flush()

    return run


def _sorted_runs(got: pa.Table, kind: type) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(shingle, set, how many sets have the shingle) by shingle; a set that came more than once counts once."""
    h = np.concatenate([np.frombuffer(b, kind) for b in got["hashes"].to_pylist()])
    owners, counts = (np.concatenate([np.frombuffer(b, t) for b in got[c].to_pylist()]) for c, t in (("owners", np.int64), ("counts", np.int32)))
    owner = np.repeat(owners, counts)
    order = np.lexsort((owner, h))
    h, owner = h[order], owner[order]
    once = np.concatenate(([True], (h[1:] != h[:-1]) | (owner[1:] != owner[:-1])))
    h, owner = h[once], owner[once]
    run = np.cumsum(np.concatenate(([True], h[1:] != h[:-1]))) - 1
    return h, owner, np.bincount(run)[run]


def _alone(parts: int):
    """How many shingles of each set no other set has, packed by partition of the sets. Cut hashes that fall together make it less, never more."""

    def run(got: pa.Table) -> pa.Table:
        _, owner, often = _sorted_runs(got, np.uint32)
        nodes, n = np.unique(owner[often == 1], return_counts=True)
        q = (nodes.view(np.uint64) % np.uint64(parts)).astype(np.int64)
        order = np.argsort(q, kind="stable")
        nodes, n = nodes[order], n[order].astype(np.int32)
        cuts = np.searchsorted(q[order], np.arange(parts + 1))
        rows = [(k, nodes[i:j].tobytes(), n[i:j].tobytes()) for k, (i, j) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if i < j]
        kinds = [pa.int32(), pa.binary(), pa.binary()]
        cols = zip(*rows, strict=True) if rows else ([], [], [])
        return pa.table([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["q", "nodes", "n"])

    return run


def _summed(got: pa.Table) -> pa.Table:
    nodes, n = (np.concatenate([np.frombuffer(b, t) for b in got[c].to_pylist()]) for c, t in (("nodes", np.int64), ("n", np.int32)))
    known, at = np.unique(nodes, return_inverse=True)
    return pa.table({"node": pa.array(known), "alone": pa.array(np.bincount(at, weights=n).astype(np.int64))})


def _frequencies(got: pa.Table) -> pa.Table:
    """The shared shingles of each set with the number of sets that have them, packed by set."""
    h, owner, often = _sorted_runs(got, np.uint64)
    h, owner, often = h[often > 1], owner[often > 1], often[often > 1]
    order = np.argsort(owner, kind="stable")
    h, owner, often = h[order], owner[order], often[order].astype(np.int32)
    nodes, start = np.unique(owner, return_index=True)
    ends = np.append(start[1:], len(owner))
    return pa.table(
        {
            "node": pa.array(nodes),
            "hashes": pa.array([h[a:b].tobytes() for a, b in zip(start, ends, strict=True)], pa.binary()),
            "often": pa.array([often[a:b].tobytes() for a, b in zip(start, ends, strict=True)], pa.binary()),
        }
    )


def _prefix(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(h, node, n, s): the part of a set's rarest shingles of which a near set must have one, and how many of its shingles any other has. Those that no other set has come first and need no row."""
    for batch in batches:
        out_h, rows = [], []
        for node, n, parts, often in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
            h = np.concatenate([np.frombuffer(b, np.uint64) for b in parts])
            f = np.concatenate([np.frombuffer(b, np.int32) for b in often])
            shared = len(h)
            take = n - -(-UP * n // DOWN) + 1 - (n - shared)
            if take <= 0:
                continue
            h = h[np.lexsort((h, f))[:take]]
            out_h.append(h)
            rows.append((node, n, shared, len(h)))
        if out_h:
            node, n, shared, many = (np.array(c, np.int64) for c in zip(*rows, strict=True))
            cols = [np.concatenate(out_h).view(np.int64), *(np.repeat(c, many) for c in (node, n, shared))]
            yield pa.record_batch([pa.array(c) for c in cols], ["h", "node", "n", "s"])


def _sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A bitmap of each set. A bit that one set has and another has not is a shingle that they do not share."""
    for batch in batches:
        made = []
        for raw in batch.column(1):
            bits = np.zeros(SKETCH_BITS // 64, np.uint64)
            spot = np.frombuffer(raw.as_py(), np.uint64) % np.uint64(SKETCH_BITS)
            np.bitwise_or.at(bits, (spot >> np.uint64(6)).astype(np.int64), np.uint64(1) << (spot & np.uint64(63)))
            made.append(bits.view(np.int64).tolist())
        if made:
            yield pa.record_batch([batch.column(0), pa.array(made, pa.list_(pa.int64()))], ["node", "bits"])


def similar(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether two sets have a Jaccard similarity of at least ``UP / DOWN``."""
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both * DOWN >= UP * (len(a) + len(b) - both)


def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        near = [similar(np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64)) for x, y in zip(batch.column(2), batch.column(3), strict=True)]
        yield batch.filter(pa.array(near, pa.bool_())).select(["u", "v"])


def _parts(sets: DataFrame) -> int:
    size = sets.agg(F.coalesce(F.sum(F.octet_length("hashes")), F.lit(0))).first()[0]
    return max(4, -(-int(size) // PART_BYTES))


def _exchange(sets: DataFrame, parts: int, fold, kind: type, schema: str) -> DataFrame:
    return sets.select("node", "hashes").mapInArrow(_deal(parts, kind), "p int, hashes binary, owners binary, counts binary").groupBy("p").applyInArrow(fold, schema)


def likely_sets(sets: DataFrame) -> DataFrame:
    """(node, n, hashes, fp), each set once: those of which other sets have enough shingles. The others, most of a corpus, are not shuffled."""
    parts = _parts(sets)
    alone = _exchange(sets, parts, _alone(parts), np.uint32, "q int, nodes binary, n binary").groupBy("q").applyInArrow(_summed, "node long, alone long")
    sizes = sets.groupBy("node").agg(F.first("n").alias("n"))
    wanted = materialise(sizes.join(alone, "node", "left").where(f"{DOWN} * (n - coalesce(alone, 0)) >= {UP} * n").select("node"), "likely")
    maybe = passes_filter(sets, F.col("node"), key_filter(wanted, F.col("node")), "maybe").where("maybe").select("node", "n", "hashes", "fp")
    some = maybe.join(wanted, "node", "left_semi").groupBy("node").agg(*[F.first(c).alias(c) for c in ("n", "hashes", "fp")])
    return materialise(some, "likely-sets")


def proposed(some: DataFrame, budget: int) -> DataFrame:
    """(a, b): links of the trie join between the fingerprints of ``some``; sets of one fingerprint are tied to its smallest."""
    heads = some.groupBy("fp").agg(F.min("node").alias("node"))
    twins = some.select("node", "fp").join(heads.select("fp", F.col("node").alias("head")), "fp").where("node <> head")
    return near_links(heads, budget).select(F.col("u").alias("a"), F.col("v").alias("b")).unionByName(twins.select(F.col("node").alias("a"), F.col("head").alias("b")))


def near_sets(some: DataFrame, budget: int = 3) -> DataFrame:
    """(u, v): verified pairs of the sets in ``some`` (node, n, hashes, fp; each once) that join all similar ones into the right components.

    What the trie of fingerprints proposes is compared first; what that joins need not meet again.

    Two sets of similarity t share at least t of either, so similar sets meet in the shingles that are left when t of
    each are set aside, taken in one order, rare ones first. Of a shingle's list each set is compared with the one that
    has the fewest shingles of its own, then, unless already joined to it, with the first and the last one; then pairs whose sets are in different components,
    as far as their sizes, what they can share at all, and bitmaps of their shingles allow the similarity. So a large group of near copies gives no pairs by the square.
    """
    often = _exchange(some, _parts(some), _frequencies, np.uint64, "node long, hashes binary, often binary")
    often = often.groupBy("node").agg(F.collect_list(F.struct("hashes", "often")).alias("parts")).join(some.select("node", "n"), "node")
    rare = often.select("node", "n", "parts.hashes", "parts.often").mapInArrow(_prefix, "h long, node long, n long, s long")
    lists = materialise(rare.withColumn("c", F.col("node")), "rare-shingles")
    # what two sets share is at most what either shares with any
    may = f"({DOWN} * least({{0}}.n, {{1}}.n) >= {UP} * greatest({{0}}.n, {{1}}.n) and {UP + DOWN} * least({{0}}.s, {{1}}.s) >= {UP} * ({{0}}.n + {{1}}.n))"
    found: list[DataFrame] = []

    def verified(pairs: DataFrame) -> None:
        x, y = (some.select(F.col("node").alias(c), F.col("hashes").alias(f"{c}_hashes")) for c in "uv")
        ordered = pairs.select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")).distinct()
        found.append(materialise(ordered.join(x, "u").join(y, "v").select("u", "v", "u_hashes", "v_hashes").mapInArrow(_verify, "u long, v long"), "similar"))

    def regroup() -> DataFrame:
        comps = connected_components(reduce(DataFrame.unionByName, found))
        return materialise(lists.drop("c").join(comps, "node", "left").select("h", "node", "n", "s", F.coalesce("component", "node").alias("c")), "lists")

    verified(proposed(some, budget))
    lists = regroup()
    own = F.expr("(n - s) / n")
    for hub in (F.min(F.struct(own.alias("own"), "node", "c", "n", "s")), F.min(F.struct("node", "c", "n", "s")), F.max(F.struct("node", "c", "n", "s"))):
        ends = lists.groupBy("h").agg(F.min("c").alias("low"), F.max("c").alias("high"), hub.alias("e")).where("low < high").select("h", "e")
        star = lists.withColumn("m", F.struct("n", "s")).join(ends, "h").where(F.expr("c <> e.c and " + may.format("m", "e")))
        verified(star.select(F.col("node").alias("a"), F.col("e.node").alias("b")))
        lists = regroup()
    mixed = lists.groupBy("h").agg(F.min("c").alias("low"), F.max("c").alias("high")).where("low < high").select("h")
    left = materialise(lists.join(mixed, "h"), "mixed")
    sketches = some.join(left.select("node").distinct(), "node", "left_semi").select("node", "hashes").mapInArrow(_sketch, "node long, bits array<long>")
    left = left.join(sketches, "node")
    groups = left.groupBy("h", "c").agg(F.collect_list(F.struct("node", "n", "s", "bits")).alias("members"), F.struct(F.min("n").alias("n"), F.max("s").alias("s")).alias("best"), F.max("n").alias("most"))
    others = groups.select("h", F.col("c").alias("d"), F.col("members").alias("others"), F.col("best").alias("o_best"), F.col("most").alias("o_most"))
    apart = f"c < d and {DOWN} * least(most, o_most) >= {UP} * greatest(best.n, o_best.n) and {UP + DOWN} * least(best.s, o_best.s) >= {UP} * (best.n + o_best.n)"
    met = groups.join(others, "h").where(apart)
    lacks = "aggregate(zip_with({0}.bits, {1}.bits, (x, y) -> bit_count(x & ~y)), 0, (t, v) -> t + v)"
    both = f"{UP + DOWN} * least(m.n - {lacks.format('m', 'o')}, o.n - {lacks.format('o', 'm')}) >= {UP} * (m.n + o.n)"
    pairs = "flatten(transform(members, m -> transform(filter(others, o -> " + may.format("o", "m") + " and " + both + "), o -> struct(m.node as a, o.node as b))))"
    verified(met.select(F.inline(F.expr(pairs))))
    return reduce(DataFrame.unionByName, found)


def shingle_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words_per_shingle: int = 5, budget: int = 3) -> DataFrame:
    """(id, component_id), one row per input row: the smallest id that links of similarity ``UP / DOWN`` or more reach.

    Equal sets are one node, named by 64 bits of its hash; texts without words are equal. Sets that only rows without
    an id have link to nothing, and their component is null.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("body")).mapInArrow(_sets(words_per_shingle), "id long, node long, n long, hashes binary, fp long")
    rows = materialise(rows, "shingles")
    ids = materialise(rows.select("id", "node"), "nodes")
    some = likely_sets(rows.where("id is not null and n > 0").select("node", "n", "hashes", "fp"))
    discard(rows)
    comps = connected_components(near_sets(some, budget))
    named = ids.join(comps, "node", "left").select("id", F.coalesce("component", "node").alias("c"))
    lowest = named.groupBy("c").agg(F.min("id").alias("component_id"))
    return named.join(lowest, "c").select(F.col("id").alias(id_col), "component_id")
