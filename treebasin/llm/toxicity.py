"""Toxicity by a support vector machine over a gapped subsequence kernel with Nyström landmarks."""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Longest piece the kernel sees; longer tokens are covered by overlapping pieces.
PIECE, STRIDE = 24, 12
_EDGE = re.compile(r"^\W+|\W+$")
_SPACED = re.compile(r"(?<!\S)(?:\w[ \t]){2,}\w(?!\w)")
_CACHE = 400_000


def pieces(text: str | None) -> list[str]:
    """Tokens of a whole text: lower-cased, parted by white space, bare of punctuation at either end, spelled-out ones closed up."""
    text = (text or "").lower()
    text = _SPACED.sub(lambda m: re.sub(r"\s", "", m[0]), text)
    out = []
    for token in text.split():
        if not (token[0].isalnum() and token[-1].isalnum()):
            token = _EDGE.sub("", token)
            if not token:
                continue
        if len(token) <= PIECE:
            out.append(token)
        else:
            out += [token[a : a + PIECE] for a in range(0, len(token) - STRIDE, STRIDE)]
    return out


def _codes(words: list[str], width: int) -> np.ndarray:
    """Code points with a mark for the start of a word; zero beyond its end."""
    out = np.zeros((len(words), width), np.int32)
    for i, w in enumerate(words):
        out[i, : len(w) + 1] = [1, *map(ord, w)][:width]
    return out


def subsequence_kernel(a: np.ndarray, b: np.ndarray, order: int, decay: float) -> np.ndarray:
    """For each row pair: the sum over common subsequences of length ``order``, each weighted by ``decay`` to its spans in both.

    Gaps cost decay but do not break a match. Prefix sums in two directions are products with triangular matrices.
    """
    same = ((a[:, :, None] == b[:, None, :]) & (a > 0)[:, :, None]).astype(np.float32) * np.float32(decay**2)

    def tri(n: int) -> np.ndarray:
        d = np.arange(n)[:, None] - np.arange(n)[None, :] - 1
        return np.where(d >= 0, float(decay) ** np.maximum(d, 0), 0).astype(np.float32)

    left, right = tri(a.shape[1]), tri(b.shape[1]).T
    ends = same
    for _ in range(order - 1):
        ends = same * (left @ (ends @ right))
    return ends.sum((1, 2), dtype=np.float64)


def _skipgrams(codes: np.ndarray) -> np.ndarray:
    """128-bit sets of hashed letter pairs at distance one and two; the gate of the kernel."""
    out = np.zeros((len(codes), 2), np.uint64)
    for step in (1, 2):
        a, b = codes[:, :-step].astype(np.uint64), codes[:, step:].astype(np.uint64)
        bit = ((a * np.uint64(31) + b) * np.uint64(0x9E3779B1) >> np.uint64(11)) % np.uint64(128)
        on = (a > 0) & (b > 0)
        for half in (0, 1):
            mask = np.where(on & (bit // 64 == half), np.uint64(1) << (bit % np.uint64(64)), np.uint64(0))
            out[:, half] |= np.bitwise_or.reduce(mask, axis=1)
    return out


@dataclass
class Landmarks:
    words: list[str]
    order: int = 3
    decay: float = 0.7
    power: int = 3
    gate: float = 0.5

    def __post_init__(self) -> None:
        self.width = max((len(w) for w in self.words), default=0) + 1
        self.codes = _codes(self.words, self.width)
        own = subsequence_kernel(self.codes, self.codes, self.order, self.decay) if self.words else np.zeros(0)
        self.norm = np.sqrt(np.maximum(own, 1e-12))
        adjacent = self.codes.copy()
        self.pairs = np.zeros((len(self.words), 2), np.uint64)
        if self.words:
            a, b = adjacent[:, :-1].astype(np.uint64), adjacent[:, 1:].astype(np.uint64)
            bit = ((a * np.uint64(31) + b) * np.uint64(0x9E3779B1) >> np.uint64(11)) % np.uint64(128)
            for half in (0, 1):
                self.pairs[:, half] = np.bitwise_or.reduce(np.where((a > 0) & (b > 0) & (bit // 64 == half), np.uint64(1) << (bit % np.uint64(64)), np.uint64(0)), axis=1)
        self.need = np.ceil(self.gate * np.bitwise_count(self.pairs).sum(1, dtype=np.int64)).astype(np.int64)

    def similarity(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Sparse (word, landmark, value): normalised kernel to a power; zero where too few letter pairs are shared."""
        rows, cols, vals = [], [], []
        for lo, hi in ((0, 8), (8, 12), (12, 16), (16, PIECE)):
            at = [i for i, w in enumerate(words) if lo < len(w) <= hi]
            for s in range(0, len(at), 20_000):
                part = np.array(at[s : s + 20_000])
                codes = _codes([words[i] for i in part], hi + 1)
                grams = _skipgrams(codes)
                common = np.bitwise_count(grams[:, None, 0] & self.pairs[None, :, 0]).astype(np.int64) + np.bitwise_count(grams[:, None, 1] & self.pairs[None, :, 1])
                w, z = np.nonzero(common >= self.need)
                if not len(w):
                    continue
                used, back = np.unique(w, return_inverse=True)
                norm = np.sqrt(np.maximum(np.concatenate([subsequence_kernel(codes[u], codes[u], self.order, self.decay) for u in np.array_split(used, -(-len(used) // 4096))]), 1e-12))
                k = np.concatenate([subsequence_kernel(codes[x], self.codes[y], self.order, self.decay) for x, y in zip(np.array_split(w, -(-len(w) // 4096)), np.array_split(z, -(-len(w) // 4096)), strict=True)])
                k = (k / (norm[back] * self.norm[z])) ** self.power
                keep = k > 0.01
                rows.append(part[w[keep]])
                cols.append(z[keep])
                vals.append(k[keep])
        if not rows:
            return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
        return np.concatenate(rows), np.concatenate(cols), np.concatenate(vals)

    def featurer(self):
        """A function of texts to document features: for each landmark its best match, the mean of its best three, then the length."""
        seen: dict[str, int] = {}
        table: list[np.ndarray] = [np.zeros((1, len(self.words)), np.float32)]
        size = [1]

        def features(texts: list[str | None]) -> np.ndarray:
            if len(seen) > _CACHE:
                seen.clear()
                table[:] = table[:1]
                size[0] = 1
            docs = [pieces(t) for t in texts]
            new = list({w for d in docs for w in d}.difference(seen))
            if new:
                seen.update(dict.fromkeys(new, 0))
                w, z, v = self.similarity(new)
                used, back = np.unique(w, return_inverse=True)
                block = np.zeros((len(used), len(self.words)), np.float32)
                block[back, z] = v
                seen.update(zip((new[i] for i in used), range(size[0], size[0] + len(used)), strict=True))
                table.append(block)
                size[0] += len(used)
            if len(table) > 1:
                table[:] = [np.concatenate(table)]
            known, m = table[0], len(self.words)
            out = np.zeros((len(docs), 2 * m + 1), np.float32)
            for i, d in enumerate(docs):
                ids = np.fromiter(map(seen.__getitem__, d), np.int64, len(d))
                ids = ids[ids > 0]
                out[i, -1] = np.log1p(len(d)) / 10
                best = np.zeros((3, m), np.float32)
                for s in range(0, len(ids), 4096):
                    stack = np.concatenate((best, known[ids[s : s + 4096]]))
                    best = np.partition(stack, len(stack) - 3, axis=0)[-3:]
                out[i, :m] = best.max(0)
                out[i, m : 2 * m] = best.mean(0)
            return out

        return features


@dataclass
class Model:
    landmarks: Landmarks
    whiten: np.ndarray
    weights: np.ndarray
    bias: float
    slope: float
    offset: float
    #: Where the labels have one class or none.
    constant: float | None = None

    def score(self, features: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(features), self.constant)
        margin = whitened(features, self.whiten) @ self.weights + self.bias
        return 1 / (1 + np.exp(-np.clip(self.slope * margin + self.offset, -500, 500)))


def whitened(features: np.ndarray, whiten: np.ndarray) -> np.ndarray:
    m = len(whiten)
    return np.concatenate((features[:, :m] @ whiten, features[:, m : 2 * m] @ whiten, features[:, 2 * m :]), axis=1).astype(np.float64)


def fit_svm(x: np.ndarray, y: np.ndarray, c: float = 1.0, steps: int = 30) -> tuple[np.ndarray, float]:
    """Linear machine with squared hinge loss, by Newton steps over the rows inside the margin; classes weigh alike."""
    sign = np.where(y > 0, 1.0, -1.0)
    cost = np.where(y > 0, len(y) / (2 * max(y.sum(), 1)), len(y) / (2 * max((1 - y).sum(), 1))) * c
    x1 = np.concatenate((x, np.ones((len(x), 1))), axis=1)
    ridge = np.eye(x1.shape[1])
    ridge[-1, -1] = 1e-6
    w, before = np.zeros(x1.shape[1]), None
    for _ in range(steps):
        inside = sign * (x1 @ w) < 1
        if before is not None and (inside == before).all():
            break
        before, xi = inside, x1[inside]
        w = np.linalg.solve(ridge + xi.T @ (xi * cost[inside, None]), xi.T @ (cost[inside] * sign[inside]))
    return w[:-1], float(w[-1])


def fit_sigmoid(margin: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Margins to probabilities, with smoothed targets."""
    p, n = y.sum(), (1 - y).sum()
    target = np.where(y > 0, (p + 1) / (p + 2), 1 / (n + 2))
    x = np.stack((margin, np.ones(len(margin))), axis=1)
    w = np.array([1.0, 0.0])
    for _ in range(60):
        q = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (q * (1 - q) + 1e-9)[:, None]) + 1e-6 * np.eye(2), x.T @ (q - target) + 1e-6 * w)
        w = w - np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return float(w[0]), float(w[1])


def pick_landmarks(ranked: list[str], m: int, **kernel) -> Landmarks:
    """Down the ranking, a word becomes a landmark unless it is close to one that already is."""
    chosen: list[str] = []
    everyone = Landmarks(ranked, **kernel)
    w, z, v = everyone.similarity(ranked)
    close = np.zeros((len(ranked), len(ranked)))
    close[w, z] = v
    taken: list[int] = []
    for i in range(len(ranked)):
        if len(taken) == m:
            break
        if not taken or close[i, taken].max() < 0.4:
            taken.append(i)
            chosen.append(ranked[i])
    return Landmarks(chosen, **kernel)


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", max_rows: int = 20_000, n_landmarks: int = 96) -> Model:
    """Fits on at most ``max_rows`` labelled rows (those with the smallest seeded hashes), the documented bound.

    Words are ranked by how much more often they are in toxic training documents; landmarks come from the top.
    Word counts and features are made on the executors; the driver gets 600 words and one feature row per training row.
    """
    given = (
        labels.where(F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull())
        .groupBy(F.col(id_col).alias("id")).agg(F.max(label_col).alias("y"))
        .orderBy(F.xxhash64("id", F.lit(11)), "id").limit(max_rows)
    )
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("body")).join(F.broadcast(given), "id").select("body", "y")

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for t, y in zip(batch.column(0), batch.column(1), strict=True):
                got = list(set(pieces(t.as_py())))
                yield pa.record_batch([pa.array(got, pa.string()), pa.array([int(y.as_py())] * len(got), pa.int64())], ["word", "y"])

    counts = rows.mapInArrow(words, "word string, y long").groupBy("word").agg(F.sum("y").alias("hit"), F.count(F.lit(1)).alias("n"))
    base = rows.agg(F.coalesce(F.sum("y"), F.lit(0)), F.count(F.lit(1))).first()
    pos, neg = int(base[0]), int(base[1]) - int(base[0])
    if not pos or not neg:
        return Model(Landmarks([]), np.zeros((0, 0)), np.zeros(1), 0.0, 1.0, 0.0, constant=float(pos > 0))
    odds = F.log((F.col("hit") + 0.5) / pos) - F.log((F.col("n") - F.col("hit") + 0.5) / neg)
    ranked = [r[0] for r in counts.where("hit >= 2 and length(word) >= 3").select("word", (odds * F.sqrt("hit")).alias("s")).where("s > 0").orderBy(F.desc("s"), "word").limit(600).collect()]
    marks = pick_landmarks(ranked, n_landmarks)

    def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        run = marks.featurer()
        for batch in batches:
            for s in range(0, batch.num_rows, 500):
                x = run(batch.column(0).slice(s, 500).to_pylist())
                yield pa.record_batch([pa.array([r.tobytes() for r in x], pa.binary()), batch.column(1).slice(s, 500).cast(pa.int64())], ["x", "y"])

    got = rows.mapInArrow(featured, "x binary, y long").toPandas()
    x, y = np.stack([np.frombuffer(b, np.float32) for b in got["x"]]), got["y"].to_numpy()
    order = np.lexsort((*x.T[:8], y))  # rows arrive in any order
    x, y = x[order], y[order]
    w, z, v = marks.similarity(marks.words)
    gram = np.zeros((len(marks.words),) * 2)
    gram[w, z] = v
    values, vectors = np.linalg.eigh((gram + gram.T) / 2 + 0.1 * np.eye(len(gram)))
    whiten = (vectors / np.sqrt(np.maximum(values, 0.05))) @ vectors.T
    x = whitened(x, whiten)
    fold = np.arange(len(y)) % 3
    out = np.zeros(len(y))
    for k in range(3):
        if 0 < y[fold != k].sum() < (fold != k).sum():
            wk, bk = fit_svm(x[fold != k], y[fold != k])
            out[fold == k] = x[fold == k] @ wk + bk
    slope, offset = fit_sigmoid(out, y)
    weights, bias = fit_svm(x, y)
    return Model(marks, whiten, weights, bias, slope, offset)


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, score) per row, over whole texts; null and empty texts are scored as texts without words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        featured = model.landmarks.featurer()
        for batch in batches:
            for s in range(0, batch.num_rows, 500):
                x = featured(batch.column(1).slice(s, 500).to_pylist())
                yield pa.record_batch([batch.column(0).slice(s, 500), pa.array(model.score(x), pa.float64())], ["id", "score"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("body"))
    return rows.mapInArrow(run, "id long, score double").select(F.col("id").alias(id_col), "score")
