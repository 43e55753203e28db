"""Language identification by hyperdimensional profiles.

Each letter has a random vector of +1 and -1 (made from the letter's code, so every worker has the same).  A letter
n-gram binds the permuted vectors of its letters by multiplication; a document bundles (adds) the vectors of its
n-grams; a language's prototype bundles the documents of that language.  A document gets the language
whose prototype has the largest cosine.

Letters are lower-cased; a run of other characters counts as one gap.  Defined cases: null text and texts without a
letter give `und` and score 0; an empty table gives an empty result; of equal cosines the first language in
alphabetical order wins; repeated rows get equal results each and count as several examples; long texts and large alphabets count whole;
only doc_id, the text and (in training) the language are read, so other columns may have any names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import batches_of_strings
from .common import U64, lean, mix, small_batches

GAP = 32
#: n-grams that are counted and bundled at a time.
BLOCK = 8192
UNKNOWN = "und"


def letter_vectors(letters: np.ndarray, dim: int) -> np.ndarray:
    """(letters, dim) of +1 and -1."""
    seeds = letters.astype(U64)[:, None] * U64(0x9E3779B97F4A7C15) + np.arange(1, dim // 64 + 1, dtype=U64) * U64(0xD1B54A32D192ED03)
    bits = np.unpackbits(mix(mix(seeds)).view(np.uint8).reshape(len(letters), -1), axis=1)[:, :dim]
    return 2 * bits.astype(np.int8) - 1


_CLASS: list[np.ndarray] = []


def letter_class() -> np.ndarray:
    """For each code point: itself if it is a letter, else GAP."""
    if not _CLASS:
        points = np.arange(0x110000, dtype=np.uint32)
        _CLASS.append(np.where([chr(c).isalpha() for c in range(0x110000)], points, GAP).astype(np.uint32))
    return _CLASS[0]


class Profiles:
    """Turns texts into bundled n-gram vectors; keeps the vectors of n-grams it has met, up to `most`."""

    def __init__(self, n: int = 3, dim: int = 1024, most: int = 20_000):
        self.n, self.dim, self.most = n, dim, most
        self.known = np.empty(0, np.int64)
        self.vectors = np.empty((0, dim), np.float32)

    def gram_vectors(self, grams: np.ndarray) -> np.ndarray:
        """grams: n letters in 21 bits each."""
        out = np.ones((len(grams), self.dim), np.int8)
        for k in range(self.n):
            letters = grams >> (21 * (self.n - 1 - k)) & 0x1FFFFF
            unique, inverse = np.unique(letters, return_inverse=True)
            out *= np.roll(letter_vectors(unique, self.dim), self.n - 1 - k, axis=1)[inverse]
        return out.astype(np.float32)

    def rows(self, grams: np.ndarray) -> np.ndarray:
        """Vectors of sorted grams."""
        new = np.setdiff1d(grams, self.known, assume_unique=True)
        if len(new) > self.most // 4:  # a large alphabet: not worth keeping
            return self.gram_vectors(grams)
        if len(self.known) + len(new) > self.most:
            self.known, self.vectors = self.known[:0], self.vectors[:0]
            new = grams
        if len(new):
            known = np.r_[self.known, new]
            order = np.argsort(known)
            self.known, self.vectors = known[order], np.concatenate([self.vectors, self.gram_vectors(new)])[order]
        return self.vectors[np.searchsorted(self.known, grams)]

    def counts(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(sorted grams, text and gram's place of each occurrence in the order of grams, whether each text has a letter)."""
        points = [np.frombuffer(t.lower().encode("utf-32-le", "replace"), np.uint32) for t in texts]
        lengths = np.array([len(x) + self.n for x in points], np.int64)
        gap = np.full(self.n, GAP, np.uint32)
        chars = letter_class()[np.concatenate([x for p in points for x in (p, gap)] or [gap[:0]])].astype(np.int64)
        doc = np.repeat(np.arange(len(texts)), lengths)
        keep = (chars != GAP) | np.r_[True, (chars[:-1] != GAP) | (doc[1:] != doc[:-1])] if len(chars) else np.empty(0, bool)
        chars, doc = chars[keep], doc[keep]
        alphabet, letter = np.unique(chars, return_inverse=True)
        size = len(alphabet)
        letters = np.zeros(len(texts), bool)
        letters[doc[chars != GAP]] = True
        if len(chars) < self.n:
            return np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.int64), letters
        whole = doc[self.n - 1 :] == doc[: len(doc) - self.n + 1]
        gram = np.zeros(len(chars) - self.n + 1, np.int64)
        for k in range(self.n):
            gram = gram * size + letter[k : k + len(gram)]
        gram, doc = gram[whole], doc[: len(gram)][whole]
        if size**self.n <= 1 << 22:
            seen = np.zeros(size**self.n, bool)
            seen[gram] = True
            found = np.flatnonzero(seen)
            place = np.zeros(len(seen), np.int64)
            place[found] = np.arange(len(found))
            column = place[gram]
        else:
            found, column = np.unique(gram, return_inverse=True)
        code = np.zeros(len(found), np.int64)
        for k in range(self.n):
            code = code << 21 | alphabet[found // size ** (self.n - 1 - k) % size]
        order = np.argsort(code)
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        column = place[column]
        if len(found) > BLOCK:
            by = np.argsort(column, kind="stable")
            doc, column = doc[by], column[by]
        return code[order], doc, column, letters

    def bundle(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(vectors of the texts, whether each has a letter)."""
        grams, doc, column, letters = self.counts(texts)
        out = np.zeros((len(texts), self.dim), np.float32)
        for a in range(0, len(grams), BLOCK):  # as many n-grams at a time as fit in memory, whatever the alphabet
            some = grams[a : a + BLOCK]
            x, z = (0, len(column)) if len(grams) <= BLOCK else np.searchsorted(column, (a, a + len(some)))
            table = np.bincount(doc[x:z] * len(some) + column[x:z] - a, minlength=len(texts) * len(some)).reshape(len(texts), -1)
            out += table.astype(np.float32) @ self.rows(some)
        return out, letters


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=-1, keepdims=True), 1e-9)


def _pieces(batches, most_chars: int = 1 << 20, most_rows: int = 256):
    for batch, texts in batches_of_strings(batches, most_chars):
        for a in range(0, len(texts), most_rows):
            yield batch.slice(a, most_rows), texts[a : a + most_rows]


def train(examples: DataFrame, text: str = "text", lang: str = "lang", n: int = 3, dim: int = 1024, per_language: int = 2000) -> tuple[list[str], np.ndarray]:
    """(languages, unit prototypes) from at most per_language examples of each language (those with the smallest hashes of doc_id).

    The sample is the fit's only bound.  Sums go to the driver: a vector for each language and task.
    """
    spark = examples.sparkSession
    small_batches(spark)
    known = examples.where(F.col(lang).isNotNull() & F.col(text).isNotNull())
    counts = {r[0]: r[1] for r in known.groupBy(lang).count().collect()}  # one row a language
    if not counts:
        return [], np.zeros((0, dim), np.float32)
    share = F.create_map(*[F.lit(x) for k, v in counts.items() for x in (k, min(1.0, per_language / v))])
    picked = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < share[F.col(lang)] * (1 << 30))

    def run(batches):
        profiles, sums = Profiles(n, dim), {}
        for batch, texts in _pieces(batches):
            vectors, letters = profiles.bundle(texts)
            vectors = _unit(vectors)
            names = np.array(batch.column(0).to_pylist(), object)
            for name in set(names):
                sums[name] = sums.get(name, 0) + vectors[(names == name) & letters].sum(0, dtype=np.float64)
        if sums:
            yield pa.RecordBatch.from_arrays([pa.array(list(sums)), pa.array([np.asarray(v, np.float64).tobytes() for v in sums.values()], pa.binary())], ["lang", "sums"])

    totals: dict[str, np.ndarray] = {}
    for r in picked.select(F.col(lang).alias("lang"), F.col(text).alias("text")).mapInArrow(lean(run), "lang string, sums binary").collect():
        totals[r["lang"]] = totals.get(r["lang"], 0) + np.frombuffer(bytes(r["sums"]), np.float64)
    names = sorted(totals)
    return names, _unit(np.array([totals[k] for k in names])).astype(np.float32)


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray], text: str = "text", n: int = 3) -> DataFrame:
    """doc_id, lang_pred, score (the cosine, 0 to 1), margin (lead over the next language)."""
    spark = docs.sparkSession
    small_batches(spark)
    names, prototypes = model
    held = spark.sparkContext.broadcast((names, prototypes))  # dim numbers a language

    def run(batches):
        names, prototypes = held.value
        profiles = Profiles(n, prototypes.shape[1])
        for batch, texts in _pieces(batches):
            vectors, letters = profiles.bundle(texts)
            if names:
                cosine = _unit(vectors) @ prototypes.T
                best = cosine.argmax(1)
                top = cosine[np.arange(len(texts)), best]
                second = np.where(np.arange(len(names)) == best[:, None], -1, cosine).max(1)
            else:
                letters, best, top, second = np.zeros(len(texts), bool), None, np.zeros(len(texts)), np.zeros(len(texts))
            lang = [names[best[k]] if letters[k] else UNKNOWN for k in range(len(texts))]
            score = np.where(letters, np.clip(top, 0, 1), 0).astype(np.float64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(lang, pa.string()), pa.array(score), pa.array(np.where(letters, top - second, 0).astype(np.float64))], ["doc_id", "lang_pred", "score", "margin"])

    return docs.select("doc_id", F.col(text).alias("text")).mapInArrow(lean(run), "doc_id long, lang_pred string, score double, margin double")
