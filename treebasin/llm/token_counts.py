"""Greedy longest-match token counts by a linear automaton that never builds the pieces."""

from __future__ import annotations

import base64
from collections import deque
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"


def read_vocabulary(path: str = VOCABULARY) -> tuple[bytes, ...]:
    """Tokens of a public vocabulary file with a base64 token and its rank on each line. Read on the driver alone."""
    with open(path, "rb") as lines:
        return tuple(base64.b64decode(line.split()[0]) for line in lines if line.strip())


class Automaton:
    """Trie of a vocabulary with failure links; each failure carries how many tokens it pops.

    At a node whose string is a token, failing pops that token and goes to the root. At any other node it pops
    what greedy matching takes from the node's string for sure and goes to the node of the rest. Each byte of a word is read once,
    and links only shorten what is pending, so the work is linear in the word. A byte that no token
    begins with counts as one unknown token.
    """

    def __init__(self, tokens: tuple[bytes, ...]) -> None:
        self.step: dict[int, int] = {}
        whole, depth_first = [False], deque([0])
        for token in tokens:
            at = 0
            for byte in token:
                key = at << 8 | byte
                if key not in self.step:
                    self.step[key] = len(whole)
                    whole.append(False)
                at = self.step[key]
            whole[at] = at != 0
        children: dict[int, list[tuple[int, int]]] = {}
        for key, to in self.step.items():
            children.setdefault(key >> 8, []).append((key & 255, to))
        self.fail, self.pops = [-1] * len(whole), [0] * len(whole)
        while depth_first:
            node = depth_first.popleft()
            for byte, to in children.get(node, ()):
                depth_first.append(to)
                if whole[to]:
                    self.fail[to], self.pops[to] = 0, 1
                    continue
                back, popped = self.fail[node], self.pops[node]
                while back >= 0 and back << 8 | byte not in self.step:
                    popped += self.pops[back]
                    back = self.fail[back]
                if back >= 0:
                    self.fail[to], self.pops[to] = self.step[back << 8 | byte], popped

    def count(self, word: bytes) -> int:
        """Tokens of one word. A node without a failure link has a string that greedy matching cannot cover: the rest is matched slowly."""
        at = total = start = 0
        step, fail, pops = self.step, self.fail, self.pops
        for k, byte in enumerate(word):
            while (to := step.get(at << 8 | byte)) is None:
                if at == 0:
                    total += 1
                    break
                if fail[at] < 0:
                    return self._plain(word)
                total += pops[at]
                at = fail[at]
            else:
                at = to
        while at != 0:
            if fail[at] < 0:
                return self._plain(word)
            total += pops[at]
            at = fail[at]
        return total

    def _plain(self, word: bytes) -> int:
        """Greedy matching by definition, for vocabularies that lack single bytes."""
        total = at = 0
        ends = {n for n in range(1, len(self.fail)) if self.fail[n] == 0 and self.pops[n] == 1}
        while at < len(word):
            node, best = 0, 1
            for k in range(at, len(word)):
                node = self.step.get(node << 8 | word[k], -1)
                if node < 0:
                    break
                if node in ends:
                    best = k + 1 - at
            total += 1
            at += best
        return total


@lru_cache(maxsize=2)
def _automaton(tokens: tuple[bytes, ...]) -> Automaton:
    return Automaton(tokens)


class _Counts(dict):
    def __init__(self, tokens: tuple[bytes, ...]) -> None:
        super().__init__()
        self.automaton = _automaton(tokens)

    def __missing__(self, word: bytes) -> int:
        if len(self) > 1_000_000:
            self.clear()
        self[word] = n = self.automaton.count(b" " + word)
        return n


def token_counts(docs: DataFrame, tokens: tuple[bytes, ...], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, n_words, n_tokens.

    ASCII white space parts words; a word is matched with one space before it, longest token first. The vocabulary is
    of fixed size and goes to the executors with the task. Null and empty texts have no tokens.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = _Counts(tokens)
        for batch in batches:
            words, total = [], []
            for text in batch.column(1):
                found = (text.as_py() or b"").split()
                words.append(len(found))
                total.append(sum(map(known.__getitem__, found)))
            yield pa.record_batch([batch.column(0), pa.array(np.array(words, np.int64)), pa.array(np.array(total, np.int64))], ["id", "n_words", "n_tokens"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("binary").alias("body"))
    return rows.mapInArrow(run, "id long, n_words long, n_tokens long").withColumnRenamed("id", id_col)
