"""Byte-pair encoding and decoding in batched numpy merge rounds.

A text is cut into chunks at the spaces before visible characters (there a pre-token always starts), chunks are
looked up in a table of those already encoded, and all new chunks of a batch are encoded together: their symbols
lie in one flat array, each round finds the lowest-rank pair of every word by binary search over the sorted pair
keys and merges it in all words at once.  A word of many hundred bytes would need as many rounds: it gets a queue of its own.

Defined cases: null text is empty and has no ids; the added token's string in a text becomes its id; texts without
spaces are split by the pattern as a whole; doc_ids may repeat or be null; an empty table gives an empty result; only doc_id and the
text column are read, so other columns may have any names.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from itertools import repeat

import numpy as np
from stencilspark import _tokenizer_assets
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import TEXT_BYTES, lean, ranges, small_batches

VOCABULARY = "byte_bpe_50k.json"
NEVER = np.iinfo(np.int64).max


def byte_letters() -> dict[str, int]:
    """The letter that stands for each byte in byte-level vocabularies: printable bytes for themselves, the others from U+0100 on."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(hidden)}


class Vocabulary:
    """Ids, merges and added tokens of a byte-level tokenizer file, as arrays.  Size: that of the file."""

    def __init__(self, content: str):
        spec = json.loads(content)
        letters = byte_letters()
        vocab: dict[str, int] = spec["model"]["vocab"]
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.size = max([*vocab.values(), *self.added.values()]) + 1
        self.bytes_of = [b""] * self.size
        for piece, i in vocab.items():
            if piece not in self.added:
                self.bytes_of[i] = bytes(letters[c] for c in piece)
        for piece, i in self.added.items():
            self.bytes_of[i] = piece.encode()
        self.byte_id = np.zeros(256, np.int64)
        for letter, b in letters.items():
            self.byte_id[b] = vocab[letter]
        self.byte_count = np.array([len(x) for x in self.bytes_of], np.int64)
        self.byte_start = np.cumsum(self.byte_count) - self.byte_count
        self.flat_bytes = np.frombuffer(b"".join(self.bytes_of), np.uint8)
        shown = [f"{i},".encode() for i in range(self.size)]
        self.digit_count = np.array([len(x) for x in shown], np.int64)
        self.digits = np.array(shown).view(np.uint8).reshape(self.size, -1)
        merges = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        keys = np.array([vocab[a] << 20 | vocab[b] for a, b in merges], np.int64)
        order = np.argsort(keys, kind="stable")
        self.keys, self.rank = keys[order], order.astype(np.int64)
        self.merged = np.array([vocab[a + b] for a, b in merges], np.int64)
        self.ranks: dict[int, tuple[int, int]] | None = None

    def merge_long(self, word: bytes) -> list[int]:
        """The ids of one word by a queue of its pairs: for words so long that rounds over all their symbols would be too many."""
        if self.ranks is None:
            self.ranks = dict(zip(self.keys.tolist(), zip(self.rank.tolist(), self.merged[self.rank].tolist(), strict=True), strict=True))
        ranks = self.ranks
        sym = self.byte_id[np.frombuffer(word, np.uint8)].tolist()
        n = len(sym)
        before, after = list(range(-1, n - 1)), [*range(1, n), -1]
        queue = []
        for k in range(n - 1):
            found = ranks.get(sym[k] << 20 | sym[k + 1])
            if found:
                queue.append((found[0], k, sym[k], sym[k + 1]))
        heapq.heapify(queue)
        while queue:
            _, k, a, b = heapq.heappop(queue)
            j = after[k]
            if sym[k] != a or j < 0 or sym[j] != b:
                continue  # one of them has been merged since
            sym[k] = ranks[a << 20 | b][1]
            sym[j] = -1
            after[k] = after[j]
            if after[j] >= 0:
                before[after[j]] = k
            for x in (before[k], k):
                y = after[x] if x >= 0 else -1
                if y >= 0:
                    found = ranks.get(sym[x] << 20 | sym[y])
                    if found:
                        heapq.heappush(queue, (found[0], x, sym[x], sym[y]))
        return [x for x in sym if x >= 0]

    def merge_words(self, words: list[bytes], longest: int = 400) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all words, one word after the other, and the number of ids of each; words over `longest` bytes one by one."""
        long = [k for k, w in enumerate(words) if len(w) > longest]
        if not long:
            return self.merge_rounds(words)
        ids, counts = self.merge_rounds([w for w in words if len(w) <= longest])
        apart = {k: self.merge_long(words[k]) for k in long}
        total = np.zeros(len(words), np.int64)
        short = np.ones(len(words), bool)
        short[long] = False
        total[short] = counts
        total[long] = [len(apart[k]) for k in long]
        start = np.cumsum(total) - total
        out = np.zeros(int(total.sum()), np.uint32)
        out[ranges(start[short], counts)] = ids
        for k in long:
            out[start[k] : start[k] + total[k]] = apart[k]
        return out, total

    def merge_rounds(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """As merge_words, in rounds over all words together."""
        sym = self.byte_id[np.frombuffer(b"".join(words), np.uint8)]
        word = np.repeat(np.arange(len(words)), np.fromiter(map(len, words), np.int64, len(words)))
        done_sym, done_word = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        while len(sym):
            first = np.r_[True, word[1:] != word[:-1]]
            starts = np.flatnonzero(first)
            inside = np.flatnonzero(~first) - 1
            pair = sym[inside] << 20 | sym[inside + 1]
            at = np.minimum(np.searchsorted(self.keys, pair), len(self.keys) - 1)
            rank = np.full(len(sym), NEVER)
            rank[inside] = np.where(self.keys[at] == pair, self.rank[at], NEVER)
            lengths = np.diff(np.r_[starts, len(sym)])
            best = np.repeat(np.minimum.reduceat(rank, starts), lengths)
            ended = best == NEVER
            done_sym.append(sym[ended])
            done_word.append(word[ended])
            # of overlapping hits (the same letter in a row) every second one, from the left
            where = np.flatnonzero((rank == best) & ~ended)
            if len(where):
                new_run = np.r_[True, np.diff(where) != 1]
                where = where[(where - where[new_run][np.cumsum(new_run) - 1]) % 2 == 0]
                sym[where] = self.merged[rank[where]]
            keep = ~ended
            keep[where + 1] = False
            sym, word = sym[keep], word[keep]
        sym, word = np.concatenate(done_sym), np.concatenate(done_word)
        return sym[np.argsort(word, kind="stable")].astype(np.uint32), np.bincount(word, minlength=len(words))

    def decode_many(self, each: list[np.ndarray]) -> list[str]:
        """Texts of the ids, added tokens included; bytes that are no UTF-8 become U+FFFD."""
        ids = np.concatenate(each) if each else np.empty(0, np.int64)
        counts = self.byte_count[ids]
        raw = self.flat_bytes[ranges(self.byte_start[ids], counts)].tobytes()
        ends = np.cumsum(np.r_[0, counts])[np.cumsum([0, *map(len, each)])].tolist()
        return [raw[a:b].decode("utf-8", "replace") for a, b in zip(ends[:-1], ends[1:], strict=True)]

    def decode(self, ids: np.ndarray) -> str:
        return self.decode_many([np.asarray(ids, np.int64)])[0]

    def decimals(self, each: list[np.ndarray]) -> list[bytes]:
        """The ids in decimal, joined by commas."""
        ids = np.concatenate(each) if each else np.empty(0, np.int64)
        raw = self.digits[ids]
        counts = self.digit_count[ids]
        raw = raw[np.arange(raw.shape[1]) < counts[:, None]].tobytes()
        ends = np.cumsum(np.r_[0, counts])[np.cumsum([0, *map(len, each)])].tolist()
        return [raw[a : max(a, b - 1)] for a, b in zip(ends[:-1], ends[1:], strict=True)]


class ChunkTable:
    """Chunks already encoded.  encode_words(chunks, plain) gives (all ids, ids of each); plain ones are a space and something visible.

    When the table has grown to `most` bytes it forgets what only one batch has held.

    A text is cut before each space, which is right if no white space follows one and no added token is in the text; other texts are
    cut with care.  Row 0 of the table stands for a cut that needs care.
    """

    def __init__(self, encode_words, added: dict[str, int], most: int = 100 << 20):
        self.encode_words, self.added, self.most = encode_words, added, most
        self.split_added = regex.compile("(" + "|".join(regex.escape(x) for x in sorted(added, key=len, reverse=True)) + ")") if added else None
        self.clear()

    def clear(self) -> None:
        self.after_space: dict[str, int] = {}  # chunks of a space and this
        self.other: dict[str, int] = {}  # all others: what texts begin with, and what was cut with care
        self.waiting: list[str] = []
        self.plain: list[np.ndarray] = []
        self.next, self.held = 1, 0
        self.start = np.zeros(1, np.int64)
        self.count = np.zeros(1, np.int64)
        self.met = np.zeros(1, np.int32)  # in how many batches
        self.flat = np.empty(0, np.uint32)

    def forget(self) -> None:
        """Keep the chunks that several batches have held, if they leave half of the room."""
        good = np.flatnonzero(self.met > 1)
        number = np.full(self.next, -1)
        number[good] = np.arange(1, len(good) + 1)
        start, count, flat = self.start[good], self.count[good], self.flat
        known = [{w: n for w, k in d.items() if (n := int(number[k])) > 0} for d in (self.after_space, self.other)]
        self.clear()
        held = sum(map(len, known[0])) + sum(map(len, known[1])) + 150 * len(good) + 4 * int(count.sum())
        if held <= self.most // 2:
            self.after_space, self.other = known
            self.next, self.held = len(good) + 1, held - 4 * int(count.sum())
            self.start, self.count = np.r_[0, np.cumsum(count) - count], np.r_[0, count]
            self.met = np.ones(self.next, np.int32)
            self.flat = flat[ranges(start, count)]

    def careful(self, text: str) -> list[str]:
        """Chunks as cut before spaces, but added tokens stand alone and white space stays with what is before it."""
        out: list[str] = []
        for part in self.split_added.split(text) if self.split_added else [text]:
            if part in self.added:
                out.append(part)
                continue
            begin = len(out)
            for k, x in enumerate(part.split(" ")):
                x = " " + x if k else x
                if k and (len(x) == 1 or x[1].isspace()) and len(out) > begin:
                    out[-1] += x
                elif x:
                    out.append(x)
        return out

    def rows(self, known: dict[str, int], words: list[str], lead: str) -> np.ndarray:
        """Rows of distinct words; unknown ones get the next rows and wait to be encoded."""
        out = np.fromiter(map(known.get, words, repeat(-1)), np.int64, len(words))
        unknown = np.flatnonzero(out < 0)
        if len(unknown):
            new = [words[k] for k in unknown.tolist()]
            if lead:
                bad = np.array([not w or w[0].isspace() for w in new])
                if bad.any():
                    known.update(dict.fromkeys((words[k] for k in unknown[bad].tolist()), 0))
                    out[unknown[bad]] = 0
                    unknown = unknown[~bad]
                    new = [words[k] for k in unknown.tolist()]
            numbers = np.arange(self.next, self.next + len(new))
            out[unknown] = numbers
            known.update(zip(new, numbers.tolist(), strict=True))
            self.next += len(new)
            self.waiting += [lead + w for w in new] if lead else new
            self.plain.append(np.full(len(new), bool(lead)))
            self.held += sum(map(len, new)) + 150 * len(new)
        return out

    def careful_rows(self, text: str) -> np.ndarray:
        """Rows of a text that is cut with care."""
        chunks = self.careful(text)
        spaced = [c[:1] == " " and len(c) > 1 and not c[1].isspace() for c in chunks]
        out = np.zeros(len(chunks), np.int64)
        for kind, known, lead in ((True, self.after_space, " "), (False, self.other, "")):
            mine = [k for k, x in enumerate(spaced) if x == kind]
            distinct = list(dict.fromkeys(chunks[k] for k in mine))
            row = dict(zip(distinct, self.rows(known, [c[1:] for c in distinct] if lead else distinct, lead).tolist(), strict=True))
            out[mine] = [row[chunks[k]] for k in mine]
        return out

    def learn(self) -> None:
        new, plain, self.waiting, self.plain = self.waiting, self.plain, [], []
        if new:
            ids, counts = self.encode_words(new, np.concatenate(plain))
            self.met = np.r_[self.met, np.zeros(len(new), np.int32)]
            begin = len(self.flat) + np.cumsum(counts) - counts
            self.start = np.r_[self.start, begin]
            self.count = np.r_[self.count, counts]
            self.flat = np.concatenate([self.flat, ids]).astype(np.uint32)

    def encode(self, texts: list[str] | pa.Array) -> list[np.ndarray]:
        """The ids of each text."""
        if not len(texts):
            return []
        if self.held + 4 * len(self.flat) > self.most:
            self.forget()
        column = texts if isinstance(texts, pa.Array) else pa.array(texts, pa.large_string())
        cut = pc.split_pattern(column, " ")
        edges = cut.offsets.to_numpy().astype(np.int64)
        words = cut.flatten().dictionary_encode()
        code, first = words.indices.to_numpy(), edges[:-1]
        beginning = np.zeros(len(code), bool)
        beginning[first] = True
        listed = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(words.dictionary)], pa.int32()), words.dictionary.cast(pa.string())), " ")[0].as_py().split(" ")  # no word has a space
        spaced = np.zeros(len(listed), bool)
        spaced[code[~beginning]] = True
        row = np.zeros(len(listed), np.int64)
        row[spaced] = self.rows(self.after_space, [w for w, x in zip(listed, spaced.tolist(), strict=True) if x], " ")
        rows = row[code]
        starts = [listed[k] for k in code[first].tolist()]
        number = {w: k for k, w in enumerate(dict.fromkeys(starts))}
        rows[first] = self.rows(self.other, list(number), "")[[number[w] for w in starts]]
        odd = np.zeros(len(texts), bool)
        odd[np.repeat(np.arange(len(texts)), np.diff(edges))[(rows == 0) & ~beginning]] = True
        for x in self.added:
            odd |= pc.match_substring(column, x).to_numpy(zero_copy_only=False)
        if odd.any():
            each = np.split(rows, edges[1:-1])
            for k in np.flatnonzero(odd).tolist():
                each[k] = self.careful_rows(column[k].as_py())
            rows = np.concatenate(each)
            edges = np.cumsum([0, *map(len, each)])
        self.learn()
        self.met[row[row > 0]] += 1
        counts = self.count[rows]
        ids = self.flat[ranges(self.start[rows], counts)]
        ends = np.cumsum(np.r_[0, counts])[edges].tolist()
        return [ids[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]


class Encoder:
    """Own byte-pair encoder over a vocabulary file."""

    def __init__(self, content: str, pattern: str = _tokenizer_assets.PATTERN):
        self.vocabulary = Vocabulary(content)
        self.pattern = regex.compile(pattern)
        self.table = ChunkTable(self.encode_chunks, self.vocabulary.added, most=64 << 20)

    def encode_chunks(self, chunks: list[str], is_plain: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all chunks, one after the other, and the number of ids of each."""
        added = self.vocabulary.added
        # chunks that begin with a space and a visible character can be cut in one go: no pre-token crosses their starts
        plain = np.flatnonzero(is_plain).tolist()
        pieces = self.pattern.findall("".join([chunks[k] for k in plain]))
        edges = np.cumsum([0, *map(len, pieces)])
        ends = np.searchsorted(edges, np.cumsum([len(chunks[k]) for k in plain]))
        per = np.zeros(len(chunks), np.int64)
        per[plain] = np.diff(np.r_[0, ends])
        order = list(plain)
        special: list[int] = []
        chosen = set(plain)
        for k, c in enumerate(chunks):
            if k not in chosen:
                order.append(k)
                if c in added:
                    special.append(len(pieces))
                    found = [c]
                else:
                    found = self.pattern.findall(c)
                pieces += found
                per[k] = len(found)
        row = {w: k for k, w in enumerate(dict.fromkeys(pieces))}
        flat, counts = self.vocabulary.merge_words([w.encode() for w in row])
        of = np.fromiter(map(row.__getitem__, pieces), np.int64, len(pieces))
        starts = (np.cumsum(counts) - counts)[of]
        lengths = counts[of]
        if special:
            flat = np.r_[flat, [added[pieces[k]] for k in special]].astype(np.uint32)
            starts[special] = np.arange(len(flat) - len(special), len(flat))
            lengths[special] = 1
        # pieces in the order of the chunks
        order = np.array(order, np.int64)
        first = np.zeros(len(chunks), np.int64)
        first[order] = np.cumsum(per[order]) - per[order]
        piece = ranges(first, per)
        out = flat[ranges(starts[piece], lengths[piece])]
        sums = np.cumsum(np.r_[0, lengths[piece]])
        edges = np.cumsum(np.r_[0, per])
        return out, np.diff(sums[edges])

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        return self.table.encode(texts)

    def decode(self, ids: np.ndarray) -> str:
        return self.vocabulary.decode(ids)


def vocabulary_content(path: str | None = None) -> str:
    """A tokenizer file's content; by default the public byte-level one of 50,257 ids."""
    with open(path or _tokenizer_assets.path(VOCABULARY), encoding="utf-8") as f:
        return f.read()


def batches_of_strings(batches, most: int = TEXT_BYTES):
    """(rows' columns, texts) of some MB each; the last column has the texts, null being empty."""
    for batch, column in batches_of_columns(batches, most):
        yield batch, column.to_pylist()


def batches_of_columns(batches, most: int = TEXT_BYTES, joined: int = 1):
    """As batches_of_strings, with the texts as an Arrow array.  joined: rows of so many batches are taken together first."""
    for batch in batches if joined == 1 else _together(batches, joined):
        texts = pc.fill_null(batch.column(batch.num_columns - 1).cast(pa.large_string()), "")
        ends = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False))
        begin = 0
        while begin < len(texts):
            stop = max(begin + 1, int(np.searchsorted(ends, (ends[begin - 1] if begin else 0) + most, "right")))
            yield batch.slice(begin, stop - begin), texts.slice(begin, stop - begin)
            begin = stop


def _together(batches, joined: int):
    held: list[pa.RecordBatch] = []
    for batch in batches:
        held.append(batch)
        if len(held) == joined:
            yield pa.concat_batches(held)
            held = []
    if held:
        yield pa.concat_batches(held)


def bpe_encode(docs: DataFrame, text: str = "text", path: str | None = None) -> DataFrame:
    """doc_id, ids (array of int) for each row."""
    spark = docs.sparkSession
    small_batches(spark)
    content = spark.sparkContext.broadcast(vocabulary_content(path))

    def run(batches):
        encoder = Encoder(content.value)
        for batch, texts in batches_of_columns(batches):
            ids = encoder.encode(texts)
            flat = np.concatenate(ids) if ids else np.empty(0, np.uint32)
            offsets = np.r_[0, np.cumsum([len(x) for x in ids])].astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat.astype(np.int32)))], ["doc_id", "ids"])

    return docs.select("doc_id", F.col(text).alias("text")).mapInArrow(lean(run), "doc_id long, ids array<int>")


def bpe_decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text of (doc_id, ids); null ids are empty."""
    spark = encoded.sparkSession
    small_batches(spark)
    content = spark.sparkContext.broadcast(vocabulary_content(path))

    def run(batches):
        vocabulary = Vocabulary(content.value)
        for batch in batches:
            texts = vocabulary.decode_many([np.array(x or [], np.int64) for x in batch.column(1).to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(lean(run), "doc_id long, text string")


def bpe_round_trip(docs: DataFrame, text: str = "text", path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: encodes and decodes in one pass, so that ids needn't leave the worker."""
    spark = docs.sparkSession
    small_batches(spark)
    content = spark.sparkContext.broadcast(vocabulary_content(path))

    def run(batches):
        encoder = Encoder(content.value)
        for batch, texts in batches_of_columns(batches):
            ids = encoder.encode(texts)
            listed = [hashlib.sha256(x).hexdigest() for x in encoder.vocabulary.decimals(ids)]
            decoded = [hashlib.sha256(x.encode()).hexdigest() for x in encoder.vocabulary.decode_many(ids)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(x) for x in ids], pa.int64()), pa.array(listed, pa.string()), pa.array(decoded, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", F.col(text).alias("text")).mapInArrow(lean(run), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
