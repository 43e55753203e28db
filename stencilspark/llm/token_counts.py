"""Greedy word-piece lengths by a linear longest-match automaton.

The vocabulary's pieces form a trie over bytes.  Each node has a failure link (where the automaton goes on after it
has popped the longest pieces that are settled) and the number of pieces popped on the way, both computed
once; so a word's piece count is found in one pass, without building pieces.  A word is a space and its bytes: the first
piece may start with the space, later ones never do, as words hold none.

Many words advance together, a byte at a time, in flat arrays.  Counts of words seen before are kept in a table of
bounded size; a very long word is walked alone.  Defined cases: null and empty texts have no words and count 0; long words
are words like any other; doc_ids may repeat or be null; an empty table gives an empty result; only doc_id and the text column are
read, so other columns may have any names.
"""

from __future__ import annotations

from collections import deque

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import Vocabulary, vocabulary_content
from .common import lean, small_batches, text_batches


class LongestMatch:
    """pieces: the vocabulary as bytes; it must hold all single bytes, so that any word can be matched."""

    def __init__(self, pieces: list[bytes]):
        child: list[dict[int, int]] = [{}]
        final = [False]
        for piece in pieces:
            node = 0
            for b in piece:
                if b not in child[node]:
                    child[node][b] = len(child)
                    child.append({})
                    final.append(False)
                node = child[node][b]
            if piece:
                final[node] = True
        if not all(b in child[0] and final[child[0][b]] for b in range(256)):
            raise ValueError("a piece for every single byte is needed")
        n = len(child)
        link, popped, rest = [0] * n, [0] * n, [0] * n
        todo = deque((0, b, v) for b, v in child[0].items())
        while todo:
            up, b, v = todo.popleft()
            if final[v]:
                link[v], popped[v] = 0, 1
            else:
                z, count = link[up], popped[up]
                while b not in child[z]:
                    count += popped[z]
                    z = link[z]
                link[v], popped[v] = child[z][b], count
            rest[v] = popped[v] + rest[link[v]]  # pieces left when the word ends here
            todo.extend((v, c, w) for c, w in child[v].items())
        keys = np.array([u << 8 | b for u in range(n) for b in child[u]], np.int64)
        to = np.array([v for u in range(n) for v in child[u].values()], np.int64)
        order = np.argsort(keys)
        self.keys, self.to = keys[order], to[order]
        self.child: dict[int, int] | None = None
        self.link, self.popped, self.rest = (np.array(x, np.int64) for x in (link, popped, rest))

    def step(self, node: np.ndarray, byte: np.ndarray) -> np.ndarray:
        """The child, or -1."""
        key = node << 8 | byte
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.to[at], -1)

    def count_long(self, word: bytes) -> int:
        """Pieces of one word, byte by byte: for words so long that stepping all words together would be too many small steps."""
        if self.child is None:
            self.child = dict(zip(self.keys.tolist(), self.to.tolist(), strict=True))
            self.links = list(zip(self.link.tolist(), self.popped.tolist(), strict=True))
        child, links = self.child, self.links
        node = total = 0
        for b in word:
            while (new := child.get(node << 8 | b)) is None:
                node, some = links[node]
                total += some
            node = new
        return total + int(self.rest[node])

    def counts(self, words: list[bytes], longest: int = 400) -> np.ndarray:
        """Pieces of each word; words over `longest` bytes one by one."""
        long = [k for k, w in enumerate(words) if len(w) > longest]
        if not long:
            return self.counts_together(words)
        out = np.zeros(len(words), np.int64)
        out[long] = [self.count_long(words[k]) for k in long]
        short = [k for k, w in enumerate(words) if len(w) <= longest]
        out[short] = self.counts_together([words[k] for k in short])
        return out

    def counts_together(self, words: list[bytes]) -> np.ndarray:
        """As counts, a byte of all words at a time."""
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        order = np.argsort(-lengths, kind="stable")  # words still running are always the first ones
        data = np.frombuffer(b"".join([words[k] for k in order]), np.uint8).astype(np.int64)
        lengths = lengths[order]
        starts = np.cumsum(lengths) - lengths
        node = np.zeros(len(words), np.int64)
        total = np.zeros(len(words), np.int64)
        for k in range(int(lengths.max(initial=0))):
            live = int(np.searchsorted(-lengths, -k, "left"))
            byte = data[starts[:live] + k]
            todo = np.arange(live)
            while len(todo):
                new = self.step(node[todo], byte[todo])
                stuck = todo[new < 0]
                node[todo[new >= 0]] = new[new >= 0]
                total[stuck] += self.popped[node[stuck]]
                node[stuck] = self.link[node[stuck]]
                todo = stuck
        out = np.empty(len(words), np.int64)
        out[order] = total + self.rest[node]
        return out


class _Known(dict):
    def __init__(self):
        self.waiting: list[bytes] = []
        self.next = self.held = 0

    def __missing__(self, word: bytes) -> int:
        self.waiting.append(word)
        self[word] = k = self.next
        self.next += 1
        self.held += len(word) + 130
        return k


def token_counts(docs: DataFrame, text: str = "text", path: str | None = None, most: int = 150 << 20) -> DataFrame:
    """doc_id, n_words, n_tokens (greedy longest-match pieces) for each row."""
    spark = docs.sparkSession
    small_batches(spark)
    vocabulary = Vocabulary(vocabulary_content(path))
    automaton = spark.sparkContext.broadcast(LongestMatch([p for k, p in enumerate(vocabulary.bytes_of) if k not in set(vocabulary.added.values())]))  # size: that of the vocabulary

    def run(batches):
        known, counts = _Known(), np.empty(0, np.int64)
        for ids, texts in text_batches(batches):
            if known.held > most:
                known, counts = _Known(), np.empty(0, np.int64)
            each = []
            for t in texts:
                words = t.split()
                each.append(np.fromiter(map(known.__getitem__, words), np.int64, len(words)))
            new, known.waiting = known.waiting, []
            if new:
                counts = np.r_[counts, automaton.value.counts([b" " + w for w in new])]
            sizes = np.array([len(x) for x in each], np.int64)
            sums = np.cumsum(np.r_[0, counts[np.concatenate(each)]])
            edges = np.cumsum(np.r_[0, sizes])
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(sizes), pa.array(np.diff(sums[edges]))], ["doc_id", "n_words", "n_tokens"])

    return docs.select("doc_id", F.col(text).alias("text")).mapInArrow(lean(run), "doc_id long, n_words long, n_tokens long")
