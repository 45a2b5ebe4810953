"""Repeated passages by fixed-block anchors: reference blocks, rolling probes, extension to whole repeats.

Positions travel as packed arrays, a row for each chunk of documents and hash partition, so that probing
every rolling window moves about six bytes per word. All hash work is numpy on Arrow batches.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treebasin.llm.common import key_filter, passes_filter
from treebasin.session import materialise

WINDOW = 50
#: Words that one chunk gathers, and text bytes that one hash partition stands for.
CHUNK_WORDS, PART_BYTES = 1 << 20, 16 << 20
_WIRE = "p int, chunk long, a binary, b binary, c binary, d binary"
_NAMES = ["p", "chunk", "a", "b", "c", "d"]
#: Odd multipliers of the two rolling hashes.
_BASES = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)


class _Words(dict):
    """Hashes of words, remembered; forgets all when it has grown large."""

    def __missing__(self, word: bytes) -> int:
        from xxhash import xxh64_intdigest

        if len(self) > 1_000_000:
            self.clear()
        self[word] = h = xxh64_intdigest(word, 7)
        return h


class _Roller:
    """Rolling polynomial hashes modulo 2**64 for windows of ``size`` words."""

    def __init__(self, base: int) -> None:
        self.base, self.up, self.down = base, np.ones(1, np.uint64), np.ones(1, np.uint64)

    def __call__(self, h: np.ndarray, size: int) -> np.ndarray:
        n = len(h)
        if n < size:
            return np.empty(0, np.uint64)
        if len(self.up) < n:
            m = max(n, 2 * len(self.up))
            self.up = np.concatenate(([np.uint64(1)], np.cumprod(np.full(m - 1, self.base, np.uint64))))
            self.down = np.concatenate(([np.uint64(1)], np.cumprod(np.full(m - 1, pow(self.base, -1, 1 << 64), np.uint64))))
        sums = np.concatenate(([np.uint64(0)], np.cumsum(h * self.up[:n], dtype=np.uint64)))
        w = (sums[size:] - sums[:-size]) * self.down[: n - size + 1]
        w ^= w >> np.uint64(29)
        w *= np.uint64(0xBF58476D1CE4E5B9)
        return w ^ (w >> np.uint64(32))


def _hashes(text: bytes, seen: _Words) -> np.ndarray:
    words = text.split()
    return np.fromiter(map(seen.__getitem__, words), np.uint64, len(words))


def _planes(u: np.ndarray) -> bytes:
    """56-bit numbers by byte planes: those of sorted numbers compress well."""
    return u.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :7].T.tobytes()


def _unplanes(b: bytes) -> np.ndarray:
    out = np.zeros((len(b) // 7, 8), np.uint8)
    out[:, :7] = np.frombuffer(b, np.uint8).reshape(7, -1).T
    return out.view("<u8").ravel()


def _bits(b: bytes, n: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(b, np.uint8), count=n).astype(bool)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int32(), pa.int64(), *[pa.binary()] * 4]
    return pa.record_batch([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], _NAMES)


def _chunk_id(keys: np.ndarray) -> int:
    """Follows from what the chunk holds, so that a task that runs again names it alike."""
    return int.from_bytes(hashlib.blake2b(keys.tobytes(), digest_size=8).digest(), "little", signed=True)


def _dealt(parts: int, chunk: int, p: np.ndarray, columns: list) -> list[tuple]:
    """A row for each hash partition; ``columns``: (array, packer)."""
    order = np.argsort(p, kind="stable")
    cuts = np.searchsorted(p[order], np.arange(parts + 1))
    packed = [(x[order], f) for x, f in columns]
    return [(k, chunk, *(f(x[a:b]) for x, f in packed), *[None] * (4 - len(columns))) for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if a < b]


def _raw(x: np.ndarray) -> bytes:
    return x.tobytes()


def _flags(x: np.ndarray) -> bytes:
    return np.packbits(x).tobytes()


def _probe_blocks(parts: int, block: int):
    """Map side of the first exchange: each chunk's rolling hashes, once each, told apart by whether a block has them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, roll = _Words(), _Roller(_BASES[0])
        keys, rolled, held = [], [], 0

        def flush() -> pa.RecordBatch:
            ids, sizes = np.array(keys, np.int64), np.array([len(w) for w in rolled])
            w = np.concatenate(rolled) & np.uint64((1 << 56) - 1)
            at = np.arange(len(w)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
            blocks = w[at % block == 0]
            u, n = np.unique(w, return_counts=True)
            anchored = np.zeros(len(u), bool)
            anchored[np.searchsorted(u, blocks)] = True
            chunk = _chunk_id(ids)
            rows = _dealt(parts, chunk, (u % np.uint64(parts)).astype(np.int64), [(u, _planes), (anchored, _flags), (n > 1, _flags)])
            per_doc = -(-sizes // block)
            rows.append((-1 - chunk % parts, chunk, ids.tobytes(), per_doc.astype(np.int64).tobytes(), blocks.tobytes(), None))
            return _batch(rows)

        for batch in batches:
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                w = roll(_hashes(text.as_py() or b"", seen), block)
                if not len(w):
                    continue
                keys.append(key)
                rolled.append(w)
                held += len(w)
                if held >= CHUNK_WORDS:
                    yield flush()
                    keys, rolled, held = [], [], 0
        if held:
            yield flush()

    return run


def _shared_blocks(got: pa.Table) -> pa.Table:
    """Hash partition side: tells each chunk which of its block hashes occur anywhere else."""
    rows = got.to_pylist()
    if rows[0]["p"] < 0:
        return got
    hashes = [_unplanes(r["a"]) for r in rows]
    dup = np.concatenate([_bits(r["c"], len(h)) for r, h in zip(rows, hashes, strict=True)])
    u, where, n = np.unique(np.concatenate(hashes), return_inverse=True, return_counts=True)
    hot = n > 1
    hot[where[dup]] = True
    out, at = [], 0
    for r, h in zip(rows, hashes, strict=True):
        mine = h[hot[where[at : at + len(h)]] & _bits(r["b"], len(h))]
        at += len(h)
        if len(mine):
            out.append((r["p"], r["chunk"], mine.tobytes(), None, None, None))
    return pa.Table.from_batches([_batch(out)]) if out else got.slice(0, 0)


def _blocks_to_docs(got: pa.Table) -> pa.Table:
    """Chunk side: shared block hashes become, for each document, a bit per block."""
    rows = got.to_pylist()
    home = next((r for r in rows if r["p"] < 0), None)
    told = [np.frombuffer(r["a"], np.uint64) for r in rows if r["p"] >= 0]
    keys, bits = [], []
    if home and told:
        shared = np.isin(np.frombuffer(home["c"], np.uint64), np.concatenate(told))
        at = 0
        for key, n in zip(np.frombuffer(home["a"], np.int64), np.frombuffer(home["b"], np.int64), strict=True):
            own = shared[at : at + n]
            at += n
            if own.any():
                keys.append(int(key))
                bits.append(_flags(own))
    return pa.table({"key": pa.array(keys, pa.int64()), "found": pa.array(bits, pa.binary())})


def _extended(shared: np.ndarray, n_words: int, window: int, block: int) -> np.ndarray:
    """Starts of the windows all of whose own blocks are shared: hits grown to the longest stretch that can repeat."""
    s = np.arange(n_words - window + 1)
    sums = np.concatenate(([0], np.cumsum(shared)))
    first, last = -(-s // block), (s + window) // block
    return s[sums[last] - sums[first] == last - first]


def _probe_windows(parts: int, window: int, block: int):
    """Map side of the second exchange: the hashes of the grown hits, once for each document, with its id."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, rolls = _Words(), [_Roller(b) for b in _BASES]
        keys, sizes, a, b, ids, held = [], [], [], [], [], 0

        def flush() -> pa.RecordBatch:
            chunk = _chunk_id(np.array(keys, np.int64))
            h, g, owner = np.concatenate(a), np.concatenate(b), np.concatenate(ids)
            ref = np.arange(len(h), dtype=np.uint32)
            p = (h % np.uint64(parts)).astype(np.int64)
            rows = _dealt(parts, chunk, p, [(h, _raw), (g, _raw), (owner, _raw), (ref, _raw)])
            starts = np.concatenate(places).astype(np.uint32)
            rows.append((-1 - chunk % parts, chunk, np.array(keys, np.int64).tobytes(), np.array(sizes, np.int64).tobytes(), starts.tobytes(), None))
            return _batch(rows)

        places: list[np.ndarray] = []
        for batch in batches:
            for key, doc, text, found in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                words = _hashes(text, seen)
                n_blocks = -(-(len(words) - block + 1) // block)
                s = _extended(_bits(found, n_blocks), len(words), window, block) if len(words) >= window else np.empty(0, np.int64)
                if not len(s):
                    continue
                h = rolls[0](words, window)[s]
                g = (rolls[1](words, window)[s] >> np.uint64(32)).astype(np.uint32)
                _, once = np.unique(h, return_index=True)  # one of equal windows of a document asks for all
                keys.append(key)
                sizes.append(len(once))
                a.append(h[once])
                b.append(g[once])
                places.append(s[once])
                ids.append(np.full(len(once), doc, np.int64))
                held += len(once)
                if held >= CHUNK_WORDS:
                    yield flush()
                    keys, sizes, a, b, ids, places, held = [], [], [], [], [], [], 0
        if held:
            yield flush()

    return run


def _later_windows(got: pa.Table) -> pa.Table:
    """Hash partition side: of equal windows, those whose document is not the smallest that holds them."""
    rows = got.to_pylist()
    if rows[0]["p"] < 0:
        return got
    h, g, owner, ref = (np.concatenate([np.frombuffer(r[c], k) for r in rows]) for c, k in zip("abcd", (np.uint64, np.uint32, np.int64, np.uint32), strict=True))
    source = np.repeat(np.arange(len(rows)), [len(r["d"]) // 4 for r in rows])
    order = np.lexsort((owner, g, h))
    h, g, owner, ref, source = h[order], g[order], owner[order], ref[order], source[order]
    new = np.concatenate(([True], (h[1:] != h[:-1]) | (g[1:] != g[:-1])))
    late = owner > owner[new][np.cumsum(new) - 1]
    ref, source = ref[late], source[late]
    out = []
    for k in np.unique(source):
        out.append((0, rows[k]["chunk"], ref[source == k].tobytes(), None, None, None))
    return pa.Table.from_batches([_batch(out)]) if out else got.slice(0, 0)


def _windows_to_docs(got: pa.Table) -> pa.Table:
    rows = got.to_pylist()
    home = next((r for r in rows if r["p"] < 0), None)
    told = [np.frombuffer(r["a"], np.uint32) for r in rows if r["p"] >= 0]
    keys, starts = [], []
    if home and told:
        place, late = np.frombuffer(home["c"], np.uint32), np.zeros(len(home["c"]) // 4, bool)
        late[np.concatenate(told)] = True
        at = 0
        for key, n in zip(np.frombuffer(home["a"], np.int64), np.frombuffer(home["b"], np.int64), strict=True):
            own = np.sort(place[at : at + n][late[at : at + n]])
            at += n
            if len(own):
                keys.append(int(key))
                starts.append(own.tobytes())
    return pa.table({"key": pa.array(keys, pa.int64()), "found": pa.array(starts, pa.binary())})


def _cut(window: int):
    """Whole texts and the starts of their removed windows to what is left."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, rolls = _Words(), [_Roller(b) for b in _BASES]
        for batch in batches:
            out = []
            for doc, text, found in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                words = (text or b"").split()
                gone = np.zeros(len(words) + 1, np.int64)
                if found:
                    told = np.frombuffer(found, np.uint32)
                    h = rolls[0](_hashes(text, seen), window)
                    starts = np.flatnonzero(np.isin(h, h[told]))
                    np.add.at(gone, starts, 1)
                    np.add.at(gone, starts + window, -1)
                covered = np.cumsum(gone)[:-1] > 0
                kept = [w for w, c in zip(words, covered.tolist(), strict=True) if not c] if found else words
                out.append((doc, len(words), len(words) - len(kept), b" ".join(kept)))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.binary()]
            if out:
                yield pa.record_batch([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], ["id", "n_words", "n_removed", "kept"])

    return run


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """One row per input row: id, n_words, n_removed, kept (the words left, joined by one space, as UTF-8 bytes).

    Words are parted by ASCII white space. A word goes if a window of ``window`` words covers it whose words, in
    order, also start in a document with a smaller id; windows are judged on the input.

    1. Anchors: every document's non-overlapping blocks of ``window / 2`` words are reference blocks; any window holds
    one of its own document whole. All rolling windows of that length probe them. A block is shared if its hash occurs
    at any other place. 2. Hits grow to the stretches all of whose blocks are shared, which
    hold every repeated window. 3. The windows in there are resolved against the smallest document that has them, by a 96-bit hash;
    consecutive ones make up the maximal repeats. No pairs are formed: a passage in a third of all documents costs
    each of them one row.

    Each exchange deals chunks of documents by hash to as many partitions as the text bytes ask for. Texts move only for
    documents that have a hit, told by a bitmap of fixed size. A null text has no words; a null id is neither
    smaller nor larger than any, so such a row stays whole. Repeated rows are one document.
    """
    block = window // 2
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("binary").alias("body"))
    rows = rows.withColumn("key", F.xxhash64("id", "body"))
    named = rows.where("id is not null and body is not null")
    size = named.agg(F.coalesce(F.sum(F.octet_length("body")), F.lit(0))).first()[0]
    parts = max(4, -(-int(size) // PART_BYTES))

    asked = named.select("key", "body").mapInArrow(_probe_blocks(parts, block), _WIRE)
    shared = asked.groupBy("p").applyInArrow(_shared_blocks, _WIRE).groupBy("chunk").applyInArrow(_blocks_to_docs, "key long, found binary")
    shared = materialise(shared.groupBy("key").agg(F.first("found").alias("found")), "blocks")

    def with_found(found: DataFrame) -> tuple[DataFrame, DataFrame]:
        """Rows that have an entry, joined to it; rows that surely have none. The filter's false hits fall into the first with a null."""
        marked = passes_filter(rows, F.col("key"), key_filter(found, F.col("key")), "maybe")
        return marked.where("maybe").drop("maybe").join(found, "key", "left"), marked.where("not maybe").drop("maybe")

    hits, _ = with_found(shared)
    asked = hits.where("found is not null").select("key", "id", "body", "found").mapInArrow(_probe_windows(parts, window, block), _WIRE)
    later = asked.groupBy("p").applyInArrow(_later_windows, _WIRE).groupBy("chunk").applyInArrow(_windows_to_docs, "key long, found binary")
    later = materialise(later.groupBy("key").agg(F.first("found").alias("found")), "windows")

    hits, rest = with_found(later)
    every = hits.select("id", "body", "found").unionByName(rest.select("id", "body", F.lit(None).cast("binary").alias("found")))
    done = every.mapInArrow(_cut(window), "id long, n_words long, n_removed long, kept binary")
    return done.select(F.col("id").alias(id_col), "n_words", "n_removed", "kept")
